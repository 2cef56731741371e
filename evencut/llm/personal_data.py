"""Personal data by patterns, and by contexts learnt from them.

Entities with a known form are seeds: mail, IP, card and phone, and keys of published formats. Long hexadecimal
strings hint at a secret but are never marked for their form alone. The lexical patterns of an entity are the two words
before it, the word before or after it with the entity's shape, and the name that it is assigned to. Spark scores the
graph of patterns and instances in rounds: a pattern is as good as the share of its instances that are known, an
instance as good as the best of its patterns make it. What good patterns find counts as known in the next round. In the
end they mark the other tokens that stand in them.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from dataclasses import dataclass

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import durable, pick, slices

#: The kinds in the order of the report.
KINDS = ("email", "ip", "card", "phone")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a digit run that fails at its head fails at every later start, so only heads are tried
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")
_LETTERS = re.compile(r"[^\W0-9_]+")
_BLANK = re.compile(r"[\x20\x09-\x0D]")
_TRIM = ".,;:!?()[]{}<>\"'|*#$%&"
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_ASSIGN = re.compile("[=:]")
_NAME = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_.-")
_VALUE = re.compile(r"""[\x20\t]*["']?([^\x20\x09-\x0D"'<>|,;=]+)""")
#: A long machine-made string: hexadecimal digits, letters and numerals mixed, of 64 bits or more.
_HINT = re.compile(r"(?<![0-9A-Za-z])(?=[a-f]*[0-9])(?=[0-9]*[a-f])[0-9a-f]{16,}(?![0-9A-Za-z])")

#: Published formats of access keys and tokens, each with the text that it must hold.
KEY_FORMS = (
    ("AKIA", r"AKIA[A-Z0-9]{16}"),
    ("ASIA", r"ASIA[A-Z0-9]{16}"),
    ("AIza", r"AIza[A-Za-z0-9_-]{35}"),
    ("ghp_", r"ghp_[A-Za-z0-9]{36}"),
    ("gho_", r"gho_[A-Za-z0-9]{36}"),
    ("ghs_", r"ghs_[A-Za-z0-9]{36}"),
    ("xox", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    ("sk_live_", r"sk_live_[A-Za-z0-9]{16,}"),
    ("eyJ", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+"),
)
_KEYS = tuple((head, re.compile(rf"(?<![A-Za-z0-9_]){form}(?![A-Za-z0-9_])")) for head, form in KEY_FORMS)
#: All kinds of the report: the base kinds, keys of a published format, and what contexts discover.
ALL_KINDS = (*KINDS, "key", "id")


@dataclass(frozen=True)
class ContextRule:
    """Patterns need ``min_seeds`` distinct known or discovered instances and a score of ``min_score``; ``rounds`` of scoring.

    Only tokens of ``min_length`` characters are marked; outside assignments they need ``min_digits`` digits as well. A
    hint counts ``hint`` of a known instance.
    """

    min_seeds: int = 5
    min_score: float = 0.6
    rounds: int = 3
    min_length: int = 6
    min_digits: int = 3
    hint: float = 0.8


def _emails(text: str) -> list[tuple[int, int]]:
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            done = found.end()
            out.append((start, done))
        at = text.find("@", max(at + 1, done))
    return out


def _luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = int(d) * (1 + i % 2)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of all base entities, by start and kind."""
    out = [(s, 0, e) for s, e in _emails(text)] if "@" in text else []
    if not _DIGIT.search(text):
        return out
    if "." in text:
        out += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 12:
            digits = m[0].replace(" ", "").replace("-", "")
            if 12 <= len(digits) <= 19 and _luhn(digits):
                out.append((m.start(), 2, m.end()))
    if "+" in text:
        out += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out)


def _shape(token: str, rule: ContextRule) -> str | None:
    """Digits as 0, runs of letters as a. None if a shorter token of this shape could be too short for a candidate: of a shape, all count or none."""
    shape = _LETTERS.sub("a", _DIGIT.sub("0", token))
    return shape if len(shape) >= rule.min_length else None


class _Words:
    """The words of one text, cut when first asked for."""

    def __init__(self, text: str):
        self.text = text
        self.starts: list[int] | None = None
        self.stops: list[int] = []

    def _cut(self) -> None:
        if self.starts is None:
            places = [m.span() for m in _WORD.finditer(self.text)]
            self.starts, self.stops = [s for s, _ in places], [e for _, e in places]

    def before(self, at: int) -> list[str]:
        """The last two words before a place; of a word that reaches over it, the part before."""
        self._cut()
        i = bisect_left(self.starts, at)
        return [_told(self.text[self.starts[k] : min(self.stops[k], at)]) for k in range(max(0, i - 2), i)]

    def after(self, at: int) -> list[str]:
        """The next word from a place on, or the rest of the one that reaches over it."""
        self._cut()
        i = bisect_right(self.stops, at)
        return [_told(self.text[max(self.starts[i], at) : self.stops[i]])] if i < len(self.starts) else []


def _told(word: str) -> str:
    """A folded word; very long ones are told by their hash."""
    return word.lower() if len(word) <= 64 else "\x00" + xxhash.xxh64_hexdigest(word.lower())


def _patterns(text: str, start: int, stop: int, rule: ContextRule, words: _Words, names: dict[int, str]) -> list[str]:
    """The two words before a place, the word on either side with the shape of what stands there, the name it is assigned to; all folded."""
    before, after, shape = words.before(start), words.after(stop), _shape(text[start:stop], rule)
    out = [" ".join(before)] if before else []
    if shape:
        out += [f"{before[-1]} \n{shape}"] if before else []
        out += [f"\n{shape} {after[0]}"] if after else []
    if start in names:
        out.append(f"{names[start]}\t=")
    return out


def assignments(text: str) -> list[tuple[int, int, str]]:
    """(start, stop, folded name) of values that follow a name and = or :, quotes and closing marks left out."""
    out = []
    if "=" not in text and ":" not in text:
        return out
    for m in _ASSIGN.finditer(text):
        stop = m.start()
        while stop and text[stop - 1] in " \t":
            stop -= 1
        start = stop
        while start and text[start - 1] in _NAME:
            start -= 1
        value = _VALUE.match(text, m.end()) if start < stop else None
        if value:
            token = value[1].rstrip(_TRIM)
            if token:
                out.append((value.start(1), value.start(1) + len(token), _told(text[start:stop])))
    return out


def key_spans(text: str) -> list[tuple[int, int]]:
    """Keys of published formats."""
    return sorted({m.span() for head, form in _KEYS if head in text for m in form.finditer(text)})


def entities(text: str, base: list[tuple[int, int, int]], rule: ContextRule) -> list[tuple[int, int, float, bool, list[str]]]:
    """(start, stop, how well known, whether it may be marked, patterns) of seeds, hints and other tokens; none but base entities overlap one another."""
    values = assignments(text)
    digits = _DIGIT.search(text) is not None
    keys = key_spans(text)
    if not (base or values or digits or keys):
        return []
    taken = sorted((s, k, e) for s, k, e in base)
    found: list[tuple[int, int, float, bool]] = [(s, e, 1.0, False) for s, _, e in base]

    def free(start: int, stop: int) -> bool:
        i = bisect_left(taken, (start,))
        return not (i < len(taken) and taken[i][0] < stop) and not (i and max(x[2] for x in taken[max(0, i - 4) : i]) > start)

    def take(spans: list[tuple[int, int, float, bool]]) -> None:
        fresh = [x for x in spans if free(x[0], x[1])]
        found.extend(fresh)
        taken.extend((s, 9, e) for s, e, _, _ in fresh)
        taken.sort()

    take([(s, e, 1.0, False) for s, e in keys])
    if digits:
        take([(*m.span(), rule.hint, True) for m in _HINT.finditer(text)])
    take([(s, e, 0.0, e - s >= rule.min_length) for s, e, _ in {s: (s, e, n) for s, e, n in reversed(values)}.values()])
    if digits:
        take([(s, e, 0.0, True) for s, e in candidate_tokens(text, taken, rule)])
    words, names = _Words(text), {s: n for s, _, n in values}
    return [(s, e, known, may, _patterns(text, s, e, rule, words, names)) for s, e, known, may in found]


def candidate_tokens(text: str, taken: list[tuple[int, int, int]], rule: ContextRule) -> list[tuple[int, int]]:
    """Identifier-like tokens outside the base spans: enough characters and digits, trimmed of marks."""
    out, at, i = [], 0, 0
    while True:
        m = _DIGIT.search(text, at)
        if not m:
            return out
        right = _BLANK.search(text, m.end())
        stop = right.start() if right else len(text)
        start = m.start()
        while start > at and not _BLANK.match(text, start - 1):
            start -= 1
        at = stop
        token = text[start:stop]
        left = len(token) - len(token.lstrip(_TRIM))
        token = token.strip(_TRIM)
        begin, end = start + left, start + left + len(token)
        while i < len(taken) and taken[i][2] <= begin:
            i += 1
        if len(token) >= rule.min_length and sum("0" <= c <= "9" for c in token) >= rule.min_digits and not (i < len(taken) and taken[i][0] < end):
            out.append((begin, end))


_ROWS = "doc_id long, h long, counts array<long>, base_sha256 string, base array<struct<start:long,kind:long,stop:long>>, seen array<struct<pattern:string,instance:long,known:double,start:long,stop:long>>"
_SPAN = pa.struct([("start", pa.int64()), ("kind", pa.int64()), ("stop", pa.int64())])
_SEEN = pa.struct([("pattern", pa.string()), ("instance", pa.int64()), ("known", pa.float64()), ("start", pa.int64()), ("stop", pa.int64())])


def _extracted(docs: DataFrame, rule: ContextRule) -> DataFrame:
    """For each row: base entities and keys, and all entities and candidate tokens with their patterns. ``seen`` has stop 0 where nothing may be marked."""
    schema = pa.schema([("doc_id", pa.int64()), ("h", pa.int64()), ("counts", pa.list_(pa.int64())), ("base_sha256", pa.string()), ("base", pa.list_(_SPAN)), ("seen", pa.list_(_SEEN))])

    def run(batches):
        def instance(x: str) -> int:
            return xxhash.xxh64_intdigest(x) - (1 << 63)

        for batch in slices(batches):
            rows = []
            for doc_id, h, text in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                text = text or ""
                base = base_spans(text)
                counts = [0, 0, 0, 0]
                for _, k, _ in base:
                    counts[k] += 1
                seen = [(p, instance(text[s:e]), known, s, e if may else 0) for s, e, known, may, patterns in entities(text, base, rule) for p in patterns]
                digest = hashlib.sha256(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in base).encode()).hexdigest()
                sure = sorted([*base, *[(s, len(KINDS), e) for s, e in key_spans(text)]])
                rows.append((doc_id, h, counts, digest, [dict(zip(("start", "kind", "stop"), b, strict=True)) for b in sure], [dict(zip(("pattern", "instance", "known", "start", "stop"), x, strict=True)) for x in seen]))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], schema.field(i).type) for i in range(6)], schema=schema)

    return pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("h"), "text").mapInArrow(run, _ROWS)


def trusted_patterns(seen: DataFrame, rule: ContextRule = ContextRule()) -> DataFrame:
    """(pattern, score) of the patterns to trust, from (pattern, instance, known: 0 to 1) rows of the whole corpus.

    Each round, a pattern's score is the sum of its distinct instances' scores over their number plus one; the
    score of an instance that is not known is that of its best trusted pattern. All patterns are judged anew in
    every round, with the instances discovered so far.
    """
    edges = durable(seen.groupBy("pattern", "instance").agg(F.max(F.col("known").cast("double")).alias("known")))
    # a pattern with fewer instances in all can never have enough that are known or discovered
    enough = edges.groupBy("pattern").agg(F.count("*").alias("n")).filter(F.col("n") >= rule.min_seeds)
    edges = durable(edges.join(enough.select("pattern"), "pattern"))
    patterns = None
    for _ in range(rule.rounds):
        if patterns is None:
            scored = edges.withColumn("score", F.col("known"))
        else:
            best = edges.join(patterns, "pattern").groupBy("instance").agg(F.max("score").alias("reached"))
            scored = edges.join(best, "instance", "left").withColumn("score", F.greatest("known", F.coalesce("reached", F.lit(0.0))))
        judged = scored.groupBy("pattern").agg((F.sum("score") / (F.count("*") + 1)).alias("score"), F.count_if(F.col("score") >= rule.min_score).alias("support"))
        patterns = durable(judged.filter((F.col("score") >= rule.min_score) & (F.col("support") >= rule.min_seeds)).select("pattern", "score"))
    return patterns


def _found(docs: DataFrame, rule: ContextRule) -> DataFrame:
    rows = durable(_extracted(docs, rule).withColumn("row", F.monotonically_increasing_id()))
    seen = rows.select("row", F.explode("seen").alias("x")).select("row", "x.*")
    trusted = trusted_patterns(seen.select("pattern", "instance", "known"), rule)
    found = seen.filter("stop > 0").join(trusted, "pattern")
    more = found.groupBy("row").agg(F.collect_set(F.struct("start", F.lit(len(KINDS) + 1).cast("long").alias("kind"), "stop")).alias("more"))
    empty = F.array().cast("array<struct<start:long,kind:long,stop:long>>")
    out = rows.join(more, "row", "left").withColumn("all", F.array_sort(F.concat("base", F.coalesce("more", empty))))
    return out.select("doc_id", "h", "counts", "base_sha256", "all")


def personal_data(docs: DataFrame, rule: ContextRule = ContextRule()) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): base counts and checksum, and all spans: base, keys and discovered ones.

    Spans are in code points, end exclusive. Null texts count as empty. Repeated rows get a row each, null doc_ids stay
    null, an empty table gives no rows, other columns are ignored.
    """
    return _found(docs, rule).drop("h")


def personal_data_report(docs: DataFrame, rule: ContextRule = ContextRule()) -> DataFrame:
    """The spans as text, with counts by kind: base kinds, ``n_key``, ``n_id`` (discovered) and ``n_spans`` (all). Odd rows as in ``personal_data``."""
    out = personal_data(docs, rule)
    names = F.array(*[F.lit(k) for k in ALL_KINDS])
    told = F.transform("all", lambda s: F.concat_ws(":", F.get(names, s["kind"].cast("int")), s["start"].cast("string"), s["stop"].cast("string")))
    counts = [F.get("counts", F.lit(i)).alias(f"n_{k}") for i, k in enumerate(KINDS)]

    def number(kind: int) -> Column:
        return F.size(F.filter("all", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{ALL_KINDS[kind]}")

    counts += [number(i) for i in range(len(KINDS), len(ALL_KINDS))]
    return out.select("doc_id", *counts, F.size("all").cast("long").alias("n_spans"), "base_sha256", F.array_join(told, ",").alias("spans"))


def redacted(docs: DataFrame, rule: ContextRule = ContextRule()) -> DataFrame:
    """(doc_id, text) with every span replaced by its kind in brackets; one row for each row of ``docs``, null texts stay null.

    Spans are told by doc_id and the text's hash, so rows that repeat a doc_id are each redacted by their own text.
    """
    spans = _found(docs, rule).select(F.col("doc_id").alias("_id"), F.col("h").alias("_h"), "all").filter(F.size("all") > 0).dropDuplicates(["_id", "_h"])
    base = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("h"))

    def run(batches):
        for batch in slices(batches):
            texts = []
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                done, parts = 0, []
                for s in found or []:
                    if s["start"] >= done:
                        parts += [text[done : s["start"]], f"[{ALL_KINDS[s['kind']]}]"]
                        done = s["stop"]
                texts.append(None if text is None else "".join(parts) + text[done:])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    same = F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("h") == F.col("_h"))
    return base.join(spans, same, "left").select("doc_id", "text", "all").mapInArrow(run, "doc_id long, text string")
