"""Removal of passages that an earlier document already has, with FM-indexes of passage shards.

A window of 13 words is routed by its anchor, the 5-word string in it with the smallest hash, so equal windows
always meet. Anchors that no two documents share need no index. Windows of one anchor that stand in a row form one
passage; distinct passages, each with the smallest doc_id that has it, fill the shards; copies of a whole text are streamed once. Every shard is indexed;
its passages stream through the index by backward search, and windows whose matching statistic reaches 13 words
learn the smallest doc_id among their occurrences. Windows of anchors that very many documents share travel one by
one, so that no group grows with the corpus.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, pick, slices, text_bytes
from .fm_index import FMIndex, interval_minima
from .suffix import WordIds


@dataclass(frozen=True)
class PassageRule:
    """``hot_documents``: anchors in more documents route their windows singly. ``shard_words``: words that an index holds about.

    ``held_passages``: passages whose content a task keeps to tell it once; ``held_words``: words whose hashes it remembers.
    """

    window: int = 13
    anchor: int = 5
    hot_documents: int = 20_000
    shard_words: int = 250_000
    held_passages: int = 25_000
    held_words: int = 150_000


class _Hashes(dict):
    """64-bit hashes of words, kept for the words of a task's recent batches."""

    def __init__(self, most: int):
        super().__init__()
        self.most = most

    def __missing__(self, word):
        if len(self) >= self.most:
            self.clear()
        self[word] = value = xxhash.xxh64_intdigest(word)
        return value


def _mix(x: np.ndarray) -> np.ndarray:
    """Scrambles 64-bit values so that their order is as good as random."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def _rolling(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of each run of ``width`` words."""
    n = len(hashes) - width + 1
    out = np.zeros(max(n, 0), np.uint64)
    if n > 0:
        for k in range(width):
            out = (out + hashes[k : k + n]) * np.uint64(0xD6E8FEB86659FD93)
    return _mix(out)


def window_anchors(hashes: np.ndarray, rule: PassageRule) -> np.ndarray:
    """Anchor of each window, as a signed long; windows may cross documents here and are masked by the caller."""
    grams = _rolling(hashes, rule.anchor)
    span = rule.window - rule.anchor + 1
    n = len(hashes) - rule.window + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    best = grams[:n].copy()
    for k in range(1, span):
        np.minimum(best, grams[k : k + n], out=best)
    return best.view(np.int64)


def _hashed(texts: list[bytes], memo: _Hashes) -> tuple[list[list[bytes]], np.ndarray, np.ndarray]:
    words = [t.split() for t in texts]
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    get = memo.__getitem__
    return words, sizes, np.fromiter((get(w) for ws in words for w in ws), np.uint64, int(sizes.sum()))


def _groups(texts: list[bytes], most: int = 1_500_000) -> list[tuple[int, int]]:
    """Slices of a batch of a few megabytes, or of one text."""
    out, start, held = [], 0, 0
    for i, t in enumerate(texts):
        held += len(t)
        if held > most or i + 1 == len(texts):
            out.append((start, i + 1))
            start, held = i + 1, 0
    return out


def document_anchors(docs: DataFrame, rule: PassageRule) -> DataFrame:
    """Distinct (anchor, h) of the texts in (h, text) rows, h being the text's hash: copies of a text count as one."""

    def run(batches):
        memo = _Hashes(rule.held_words)
        for batch in slices(batches):
            ids, texts = batch.column(0).to_numpy(zero_copy_only=False), [t or b"" for t in text_bytes(batch.column(1))]
            for s, e in _groups(texts):
                _, sizes, hashes = _hashed(texts[s:e], memo)
                anchors = window_anchors(hashes, rule)
                doc = np.repeat(np.arange(e - s), sizes)
                n = len(anchors)
                inside = doc[:n] == doc[rule.window - 1 :] if n else np.zeros(0, bool)
                anchors, doc = anchors[inside], doc[:n][inside]
                new = np.ones(len(anchors), bool)
                new[1:] = (anchors[1:] != anchors[:-1]) | (doc[1:] != doc[:-1])
                anchors, doc = anchors[new], doc[new]
                yield pa.RecordBatch.from_arrays([pa.array(anchors), pa.array(ids[s:e][doc])], names=["anchor", "h"])

    return docs.mapInArrow(run, "anchor long, h long")


def shared_anchors(anchors: DataFrame, rule: PassageRule) -> DataFrame:
    """(h, anchor, hot) of the anchors that at least two texts have, in one shuffle.

    Each anchor's rows come in a row; those of an anchor beyond ``hot_documents`` stream through, so a task holds
    no more than that number at once.
    """

    def run(batches):
        key, held, hot, mixed = None, [], False, False

        def emit(h: np.ndarray, anchor: np.ndarray, flag: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(h), pa.array(anchor), pa.array(flag)], names=["h", "anchor", "hot"])

        def close():
            h = np.concatenate(held) if held else np.zeros(0, np.int64)
            return emit(h, np.full(len(h), key or 0, np.int64), np.full(len(h), hot)) if mixed else emit(h[:0], h[:0], np.zeros(0, bool))

        for batch in batches:
            anchor, h = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            if not len(anchor):
                continue
            starts = np.append(0, np.flatnonzero(anchor[1:] != anchor[:-1]) + 1)
            stops = np.append(starts[1:], len(anchor))
            # groups that lie wholly inside the batch, all at once
            low, high, size = np.minimum.reduceat(h, starts), np.maximum.reduceat(h, starts), stops - starts
            whole = np.ones(len(starts), bool)
            whole[[0, -1]] = False
            take = np.repeat(whole & (low < high), size)
            yield emit(h[take], anchor[take], np.repeat(size > rule.hot_documents, size)[take])
            for g in dict.fromkeys((0, len(starts) - 1)):
                if anchor[starts[g]] != key:
                    yield close()
                    key, held, hot, mixed = int(anchor[starts[g]]), [], False, False
                held = [np.unique(np.concatenate([*held, h[starts[g] : stops[g]]]))]  # copies of a text count once
                mixed = mixed or len(held[0]) > 1
                if hot or len(held[0]) > rule.hot_documents:
                    hot = True
                    yield close()
                    held = []
        yield close()

    dealt = anchors.repartition("anchor").sortWithinPartitions("anchor")
    return dealt.mapInArrow(run, "h long, anchor long, hot boolean")


_PASSAGES = "doc_id long, h long, start long, shard_key long, id long, words string, least long, most long"


def _passages(joined: DataFrame, rule: PassageRule) -> DataFrame:
    """Occurrences (doc_id, h, start, shard_key, id) of all passages with shared anchors and, about once for each task, each passage's
    content (shard_key, id, words, least, most); ``joined`` has doc_id, h (the text's hash), text, anchors and hot."""

    def run(batches):
        memo = _Hashes(rule.held_words)
        width = rule.window
        contents: dict[tuple[int, int], list] = {}

        def told(occurrences: tuple, known: list) -> pa.RecordBatch:
            n, m = len(occurrences[0]), len(known)
            first = [pa.array([*a, *b], pa.int64()) for a, b in (*[(o, [None] * m) for o in occurrences[:3]], (occurrences[3], [k[0] for k, _ in known]), (occurrences[4], [k[1] for k, _ in known]))]
            words = pa.array([None] * n + [v[0] for _, v in known], pa.binary()).cast(pa.string())
            return pa.RecordBatch.from_arrays([*first, words, *[pa.array([None] * n + [v[i] for _, v in known], pa.int64()) for i in (1, 2)]], names=[c.split()[0] for c in _PASSAGES.split(", ")])

        for batch in slices(batches):
            ids, hs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist(), [t or b"" for t in text_bytes(batch.column(2))]
            lists, hots = batch.column(3), batch.column(4)
            for s, e in _groups(texts):
                out: tuple[list, ...] = ([], [], [], [], [])
                words, sizes, hashes = _hashed(texts[s:e], memo)
                at = np.cumsum(sizes) - sizes
                for i in range(e - s):
                    n = sizes[i] - width + 1
                    if n <= 0:
                        continue
                    own = hashes[at[i] : at[i] + sizes[i]]
                    anchors = window_anchors(own, rule)
                    shared = np.isin(anchors, lists[s + i].values.to_numpy())
                    if not shared.any():
                        continue
                    hot = hots[s + i].values.to_numpy()
                    single = np.isin(anchors, hot) if len(hot) else np.zeros(n, bool)
                    first = shared.copy()
                    first[1:] &= (anchors[1:] != anchors[:-1]) | ~shared[:-1] | single[1:] | single[:-1]
                    begin = np.flatnonzero(first)
                    last = shared.copy()
                    last[:-1] &= (anchors[1:] != anchors[:-1]) | ~shared[1:] | single[1:] | single[:-1]
                    stop = np.flatnonzero(last) + width
                    whole = _rolling(own, width).view(np.int64) if single.any() else anchors
                    keys = np.where(single[begin], whole[begin], anchors[begin]).tolist()
                    ws, doc = words[i], ids[s + i]
                    parts = [b" ".join(ws[a:b]) for a, b in zip(begin.tolist(), stop.tolist(), strict=True)]
                    names = [xxhash.xxh64_intdigest(p) - (1 << 63) for p in parts]
                    out[0].extend([doc] * len(parts))
                    out[1].extend([hs[s + i]] * len(parts))
                    out[2].extend(begin.tolist())
                    out[3].extend(keys)
                    out[4].extend(names)
                    for key, part in zip(zip(keys, names, strict=True), parts, strict=True):
                        seen = contents.get(key)
                        if seen is None:
                            contents[key] = [part, doc, doc]
                        else:
                            seen[1], seen[2] = min(seen[1], doc), max(seen[2], doc)
                yield told(out, [])
                if len(contents) >= rule.held_passages:
                    yield told(((),) * 5, list(contents.items()))
                    contents.clear()
        yield told(((),) * 5, list(contents.items()))

    return joined.mapInArrow(run, _PASSAGES)


def search_shard(passages: list[bytes], least_doc: np.ndarray, most_doc: np.ndarray, window: int) -> list[list[tuple[int, int, int]]]:
    """For each passage of a shard: (first window, end of windows, smallest doc_id) of windows that a smaller document has than the passage's last one."""
    numbers = WordIds()
    words = [p.split() for p in passages]
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    symbols = np.fromiter((numbers[w] for ws in words for w in ws), np.int64, int(sizes.sum()))
    stop = np.cumsum(sizes)
    owner = np.repeat(np.arange(len(words)), sizes)
    starts = (stop - sizes)[owner]
    index = FMIndex(symbols, stop[owner], starts, len(numbers))
    place = np.arange(len(symbols)) - window + 1 - starts
    length, low, high = index.matches(symbols, starts, window, least=2, ends=np.flatnonzero(place >= 0))
    least = least_doc[owner]  # a window that stands nowhere else has its passage's documents
    found = np.flatnonzero(length >= window)
    least[found] = interval_minima(least_doc[owner][index.suffixes], low[found], high[found])
    ends = np.flatnonzero((place >= 0) & (least < most_doc[owner]))
    out: list[list[tuple[int, int, int]]] = [[] for _ in passages]
    if len(ends):
        # windows in a row with the same smallest doc_id are told once
        o, p, m = owner[ends], place[ends], least[ends]
        cut = np.flatnonzero((o[1:] != o[:-1]) | (p[1:] != p[:-1] + 1) | (m[1:] != m[:-1])) + 1
        for a, b in zip(np.append(0, cut).tolist(), (np.append(cut, len(ends)) - 1).tolist(), strict=True):
            out[o[a]].append((int(p[a]), int(p[b]) + 1, int(m[a])))
    return out


def _searched(contents: DataFrame, rule: PassageRule) -> DataFrame:
    """(shard_key, id, first, stop, least) from contents (shard_key, id, words, least, most), each passage once a task."""

    def run(batches):
        held: dict[tuple[int, int], list] = {}
        last, total = None, 0

        def flush():
            values = list(held.values())
            found = search_shard([x[0] for x in values], np.array([x[1] for x in values], np.int64), np.array([x[2] for x in values], np.int64), rule.window)
            rows = [(*key, a, b, m) for key, spans in zip(held, found, strict=True) for a, b, m in spans]
            return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in (zip(*rows, strict=True) if rows else [()] * 5)], names=["shard_key", "id", "first", "stop", "least"])

        for batch in batches:
            for key, name, w, a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), text_bytes(batch.column(2)), batch.column(3).to_pylist(), batch.column(4).to_pylist(), strict=True):
                if total >= rule.shard_words and key != last:
                    yield flush()
                    held, total = {}, 0
                last = key
                seen = held.get((key, name))
                if seen is None:
                    held[key, name] = [w, a, b]
                    total += w.count(b" ") + 1
                else:
                    seen[1], seen[2] = min(seen[1], a), max(seen[2], b)
        if held:
            yield flush()

    dealt = contents.repartition("shard_key").sortWithinPartitions("shard_key")
    return dealt.mapInArrow(run, "shard_key long, id long, first long, stop long, least long")


#: Longer than any text: a span that removes all words.
EVERYTHING = 1 << 31


def repeated_windows(docs: DataFrame, rule: PassageRule = PassageRule()) -> DataFrame:
    """(doc_id, h, first, stop): word spans covered by windows that also start in a document with a smaller doc_id; h is the text's hash.

    Rows that repeat a doc_id with other texts are told apart by h. Equal texts are streamed once: all but the copy with the smallest doc_id lose every word (if they have a window).
    """
    base = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("doc_id is not null and text is not null")
    hashed = base.withColumn("h", F.xxhash64("text"))
    shared = shared_anchors(document_anchors(hashed.select("h", "text"), rule), rule)
    lists = shared.groupBy("h").agg(F.collect_set("anchor").alias("anchors"), F.collect_set(F.when(F.col("hot"), F.col("anchor"))).alias("hot"))
    ids = hashed.select("doc_id", "h", F.xxhash64(F.lit("b"), "text").alias("h2"))
    firsts = ids.groupBy("h", "h2").agg(F.min("doc_id").alias("least"))
    streamed = hashed.join(lists.join(firsts, "h").select(F.col("h").alias("_h"), "least", "anchors", "hot"), (F.col("doc_id") == F.col("least")) & (F.col("h") == F.col("_h")))
    passages = durable(_passages(streamed.select("doc_id", "h", "text", "anchors", "hot"), rule))
    found = _searched(passages.filter("words is not null").select("shard_key", "id", "words", "least", "most"), rule)
    places = passages.filter("words is null").select("doc_id", "h", "start", "shard_key", "id").join(found, ["shard_key", "id"]).filter("least < doc_id")
    spans = places.select("doc_id", "h", (F.col("start") + F.col("first")).alias("first"), (F.col("start") + F.col("stop") + (rule.window - 1)).alias("stop"))
    copies = ids.join(firsts, ["h", "h2"]).filter("least < doc_id").select("doc_id", "h", F.lit(0).cast("long").alias("first"), F.lit(EVERYTHING).cast("long").alias("stop"))
    return spans.unionByName(copies)


def _cut(docs: DataFrame, rule: PassageRule, columns: str, make) -> DataFrame:
    spans = repeated_windows(docs, rule).distinct().groupBy("doc_id", "h").agg(F.collect_list("first").alias("firsts"), F.collect_list("stop").alias("stops"))
    base = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("h"))
    names = [c.split()[0] for c in columns.split(", ")]

    def run(batches):
        for batch in slices(batches):
            ids, texts = batch.column(0).to_pylist(), text_bytes(batch.column(1))
            firsts, stops = batch.column(2), batch.column(3)
            rows = []
            for i, t in enumerate(texts):
                ws = (t or b"").split()
                kept = ws
                if firsts[i].is_valid:
                    edge = np.zeros(len(ws) + 1, np.int64)
                    if len(ws) >= rule.window:
                        np.add.at(edge, firsts[i].values.to_numpy(), 1)
                        np.add.at(edge, np.minimum(stops[i].values.to_numpy(), len(ws)), -1)
                    gone = np.cumsum(edge[:-1]) > 0
                    kept = [w for w, g in zip(ws, gone.tolist(), strict=True) if not g]
                rows.append((ids[i], *make(t, ws, kept)))
            yield pa.RecordBatch.from_pylist([dict(zip(names, r, strict=True)) for r in rows], schema=_arrow(columns))

    return base.join(spans, ["doc_id", "h"], "left").select("doc_id", "text", "firsts", "stops").mapInArrow(run, columns)


def _arrow(columns: str) -> pa.Schema:
    kinds = {"long": pa.int64(), "string": pa.string()}
    return pa.schema([(c.split()[0], kinds[c.split()[1]]) for c in columns.split(", ")])


def passage_report(docs: DataFrame, rule: PassageRule = PassageRule()) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): words, removed words, and the checksum of what is kept.

    Null and empty texts have no words. Rows without a doc_id lose nothing and take nothing. Rows that repeat a
    doc_id stand at one place of the order, and each is judged on its own text. An empty table gives no rows.
    """
    return _cut(docs, rule, "doc_id long, n_words long, n_removed long, kept_sha256 string", lambda t, ws, kept: (len(ws), len(ws) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()))


def without_repeats(docs: DataFrame, rule: PassageRule = PassageRule()) -> DataFrame:
    """(doc_id, text) with repeated passages taken out; texts that lose nothing stay as they are, null texts stay null. Odd rows as in ``passage_report``."""
    return _cut(docs, rule, "doc_id long, text string", lambda t, ws, kept: ((t if len(kept) == len(ws) else b" ".join(kept)).decode() if t is not None else None,))
