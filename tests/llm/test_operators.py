"""Corpus operators against brute force, on odd rows and on a whole small table."""

import hashlib
import math
import os
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from evencut.llm import decontamination, licences, mixing, personal_data, quality_classifier, quality_rules, sharding, simhash, substring_dedup, suffix, token_counts
from evencut.llm.registry import TOKENIZERS, oracle_sql, queries
from tests.conftest import same_rows
from tests.llm.conftest import FOLD

BLANK = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def rows_of(docs):
    return [(r.doc_id, r.text) for r in docs.collect()]


@pytest.fixture(scope="session")
def small_docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_same_as_sql(spark, sf, duck, name):
    assert same_rows(queries()[name](spark, sf), duck, oracle_sql()[name])


def test_repeat_lengths_brute():
    rng = random.Random(1)
    for _ in range(100):
        docs = [[rng.randrange(3) for _ in range(rng.randrange(0, 25))] for _ in range(4)]
        symbols = np.array([x + 10 * d for d, ws in enumerate(docs) for x in ws], np.int64)
        ends = np.repeat(np.cumsum([len(d) for d in docs]), [len(d) for d in docs])
        want = []
        for ws in docs:
            for i in range(len(ws)):
                best = 0
                for j in range(len(ws)):
                    k = 0
                    while i != j and max(i, j) + k < len(ws) and ws[i + k] == ws[j + k]:
                        k += 1
                    best = max(best, k)
                want.append(best)
        assert suffix.repeat_lengths(symbols, ends).tolist() == want


def brute_quality(text, rules):
    ws = BLANK.findall(text or "")

    def cover(k):
        seen = Counter(tuple(ws[i : i + k]) for i in range(len(ws) - k + 1))
        hit = set()
        for i in range(len(ws) - k + 1):
            if seen[tuple(ws[i : i + k])] > 1:
                hit.update(range(i, i + k))
        return len(hit)

    lines = [x for x in (text or "").split("\n") if BLANK.search(x)]
    n3 = cover(3)
    failed = len(ws) < 50 or 100 * n3 > 50 * len(ws)
    return len(ws), sum(map(len, ws)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), n3, failed, cover(rules.min_repeat_words)


def test_quality_rules(odd_docs, no_docs):
    rules = quality_rules.RepetitionRules()
    got = quality_rules.repetition_report(odd_docs, rules).collect()
    texts = defaultdict(list)
    for i, t in rows_of(odd_docs):
        texts[i].append(brute_quality(t, rules))
    for r in got:
        want = next(w for w in texts[r.doc_id] if w[1] == r.word_chars)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed, r.n_covered_words) == want
        assert not (r.base_failed and r.kept)
    assert len(got) == odd_docs.count()
    assert quality_rules.repetition_report(no_docs).count() == 0
    kept = quality_rules.keep_unrepetitive(odd_docs)
    assert kept.columns == odd_docs.columns and kept.count() == sum(r.kept for r in got)


def test_repeated_spans():
    text = "a b c d e x a b c d e y a b c"
    assert quality_rules.repeated_spans(text, 3) == [(0, 3, 3), (0, 5, 2), (6, 3, 3), (6, 5, 2), (12, 3, 3)]


def test_deepest_intervals_cover_what_maximal_repeats_cover():
    rng = random.Random(12)
    for _ in range(150):
        ws = [rng.choice("abc") for _ in range(rng.randrange(0, 60))]
        passage = [rng.choice("xyz") for _ in range(6)]
        ws = ws[:20] + passage + ws[20:40] + passage + ws[40:]
        for least in (2, 4):
            spans = quality_rules.repeated_spans(" ".join(ws), least)
            want = sorted({k for s, n, _ in spans for k in range(s, s + n)})
            symbols = np.array([ord(w) for w in ws], np.int64)
            length = suffix.repeat_lengths(symbols, np.full(len(ws), len(ws)))
            at = np.flatnonzero(length >= least)
            assert np.flatnonzero(suffix.covered(at, length[at], len(ws))).tolist() == want
            assert max((n for _, n, _ in spans), default=0) == (length.max() if length.max() >= least else 0)


def jump(key, n):
    key &= (1 << 64) - 1
    b, j = -1, 0
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) & ((1 << 64) - 1)
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def test_jump_shards(spark, odd_docs, no_docs, small_docs):
    keys = [0, 1, -1, 2**63 - 1, -(2**63), *range(300)]
    df = spark.createDataFrame([(k,) for k in keys], "k long")
    for n in (1, 8, 9, 40):
        assert all(r.s == jump(r.k, n) for r in df.select("k", sharding.jump_shard(df.k, n).alias("s")).collect())
    for docs in (odd_docs, small_docs):
        texts = Counter((i, zlib.crc32((t or "").encode()), len((t or "").encode()) + 1) for i, t in rows_of(docs))
        got = sharding.shard_report(docs, 8).collect()
        assert Counter((r.doc_id, r.text_crc32, r.size) for r in got) == texts
        slots = defaultdict(list)
        for r in got:
            slots[r.shard].append(r.slot)
            assert r.shard == jump(r.doc_id or 0, 8) and r.grown_shard in (r.shard, 8)
        assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    assert sharding.shard_report(no_docs).count() == 0


def test_shards_keep_all_columns(spark, odd_docs, tmp_path):
    clash = odd_docs.selectExpr("*", "7 as _cell2", "'x' as shard", "1.5 as _slot", "'s' as slot", "3 as _place", "4 as grown_shard")
    out = sharding.in_shards(clash, 8)
    assert out.columns == [c for c in clash.columns if c not in ("shard", "slot")] + ["shard", "slot"]
    assert Counter((r.doc_id, r.shard) for r in out.collect()) == Counter((i, jump(i or 0, 8)) for i, _ in rows_of(odd_docs))
    sharding.write_shards(clash, f"{tmp_path}/shards", 8)
    back = spark.read.parquet(f"{tmp_path}/shards")
    assert Counter((r.doc_id, r.text, r.shard) for r in back.collect()) == Counter((i, t, jump(i or 0, 8)) for i, t in rows_of(odd_docs))


def test_token_counts(spark, odd_docs, small_docs, no_docs):
    from tokenizers import Tokenizer, models, pre_tokenizers

    vocabulary = token_counts.load_vocabulary(f"{TOKENIZERS}/piece_bpe_32k.model")
    specials = [("<unk>", 0.0)] + [(f"<0x{b:02X}>", 0.0) for b in range(256)]
    model = Tokenizer(models.Unigram([*specials, *vocabulary.pieces], unk_id=0, byte_fallback=True))
    del pre_tokenizers
    for docs in (odd_docs, small_docs):
        want = Counter((i, len(model.encode((" " + t).replace(" ", "▁"), add_special_tokens=False).ids) if t else 0) for i, t in rows_of(docs))
        assert Counter((r.doc_id, r.n_tokens) for r in token_counts.token_counts(docs, vocabulary).collect()) == want
    assert token_counts.token_counts(no_docs, vocabulary).count() == 0


def test_token_counts_brute():
    rng = random.Random(3)
    for _ in range(60):
        pieces = {"".join(rng.choice("ab▁") for _ in range(rng.randrange(1, 4))): float(-rng.randrange(1, 6)) for _ in range(8)}
        vocabulary = token_counts.UnigramVocabulary(tuple(sorted(pieces.items())), byte_fallback=False)
        text = "".join(rng.choice("abc ") for _ in range(12)) or "a"
        score, _ = token_counts.PieceCounter(vocabulary).solve(text)
        full = ("▁" + text.replace(" ", "▁"))
        best = [0.0] + [-math.inf] * len(full)
        for e in range(1, len(full) + 1):
            for s in range(e):
                if full[s:e] in pieces:
                    best[e] = max(best[e], best[s] + pieces[full[s:e]])
            if full[e - 1] not in pieces:
                best[e] = max(best[e], best[e - 1] + vocabulary.unknown_score)
        assert score == best[-1]


def brute_contamination(text, bench, width=13):
    ws = ALNUM.findall((text or "").translate(FOLD))
    hit, items = set(), set()
    for item, b in bench:
        bw = ALNUM.findall((b or "").translate(FOLD))
        n = min(width, len(bw))
        grams = {tuple(bw[i : i + n]) for i in range(len(bw) - n + 1)} if n else set()
        for i in range(len(ws) - n + 1) if n else ():
            if tuple(ws[i : i + n]) in grams:
                hit.update(range(i, i + n))
                items.add(str(item))
    return len(ws), len(hit), len(items), hashlib.sha256(",".join(sorted(items)).encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(ws)


def test_decontamination(spark, odd_docs, no_docs):
    texts = rows_of(odd_docs)
    bench = [(1, " ".join(texts[6][1].split()[5:30])), (2, "One TWO"), (3, None), (4, ""), (5, " ".join(texts[6][1].split()[20:40])), (5, "one"), (6, " ".join(texts[10][1].split()[100:120]))]
    b = spark.createDataFrame([(i, t, "clash") for i, t in bench], "item_id long, text string, window string")
    want = Counter((i, *brute_contamination(t, bench)) for i, t in texts)
    got = decontamination.contamination_report(odd_docs, b)
    assert Counter((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got.collect()) == want
    clean = decontamination.decontaminated(odd_docs, b)
    assert clean.columns == odd_docs.columns and clean.count() == sum(n for k, n in want.items() if not k[-1])
    assert decontamination.contamination_report(no_docs, b).count() == 0
    assert not any(r.n_hit for r in decontamination.contamination_report(odd_docs, b.filter("false")).collect())
    cut = {r.doc_id: r.text for r in decontamination.without_spans(odd_docs.filter("doc_id in (6, 8)"), b).collect()}
    ws = ALNUM.findall(texts[6][1].translate(FOLD))
    assert len(cut[6].split()) == len(ws) - brute_contamination(texts[6][1], bench)[1]


def test_decontamination_with_a_full_bitmap(spark, odd_docs, monkeypatch):
    """The same rows where the bitmap lets every block pass and no table is broadcast."""
    texts = rows_of(odd_docs)
    bench = [(1, "one two"), (2, " ".join(texts[6][1].split()[5:30])), (3, " ".join(texts[10][1].split()[100:140]))]
    b = spark.createDataFrame(bench, "item_id long, text string")
    want = Counter((i, *brute_contamination(t, bench)) for i, t in texts)
    monkeypatch.setattr(decontamination, "_bitmap", lambda blocks, n: [-1])
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert Counter((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in decontamination.contamination_report(odd_docs, b).collect()) == want
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def brute_without(text, bench, width=13):
    ws = ALNUM.findall((text or "").translate(FOLD))
    gone = set()
    for _, b in bench:
        bw = ALNUM.findall((b or "").translate(FOLD))
        n = min(width, len(bw))
        grams = {tuple(bw[i : i + n]) for i in range(len(bw) - n + 1)} if n else set()
        for i in range(len(ws) - n + 1) if n else ():
            if tuple(ws[i : i + n]) in grams:
                gone.update(range(i, i + n))
    return " ".join(w for i, w in enumerate(ws) if i not in gone)


def test_spans_are_taken_out(spark, odd_docs):
    texts = rows_of(odd_docs)
    bench = [(1, " ".join(texts[6][1].split()[5:30])), (2, "One TWO"), (3, " ".join(texts[10][1].split()[100:140])), (4, " ".join(texts[10][1].split()[-20:]))]
    b = spark.createDataFrame(bench, "item_id long, text string")
    want = Counter((i, brute_without(t, bench)) for i, t in texts)
    assert Counter(map(tuple, decontamination.without_spans(odd_docs, b).collect())) == want
    assert Counter(map(tuple, decontamination.without_spans(odd_docs, b.filter("false")).collect())) == Counter((i, brute_without(t, [])) for i, t in texts)


def brute_mix(rows, weights=(5, 2, 1), passes=3):
    """(doc_id, source, text) rows: copies of each row, the queue walked ticket by ticket."""
    sizes = Counter()
    for _, s, t in rows:
        sizes[s] += len(BLANK.findall(t or ""))
    order = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    left, open_, target = sum(sizes.values()), set(order), {}
    while open_:
        share = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if passes * sizes[s] <= share * weight[s]}
        for s in full or open_:
            target[s] = float(passes * sizes[s]) if full else share * weight[s]
            left -= target[s]
        open_ -= full or open_
    queues = defaultdict(list)
    for n, (i, s, t) in enumerate(rows):
        inner = hashlib.md5((t or "").encode()).hexdigest()
        key = int(hashlib.md5(f"mix{'' if i is None else i}:{inner}".encode()).hexdigest()[:15], 16)
        queues[s].append((key, -1 if i is None else i, len(BLANK.findall(t or "")), n))
    tickets = []
    for rank, s in enumerate(order):
        reached = 0
        for turn in range(passes):
            for _, _, size, n in sorted(queues[s]):
                if size and target[s]:
                    reached += size
                    tickets.append((reached / target[s], rank, reached - turn * sizes[s], turn, size, n))
    spent, copies = 0, Counter()
    for *_, size, n in sorted(tickets):
        spent += size
        if spent > sum(sizes.values()):
            break
        copies[n] += 1
    return copies


def test_mixing_brute(spark, small_docs, odd_docs):
    for docs in (small_docs, odd_docs):
        rows = [(r.doc_id, r.source, r.text) for r in docs.collect()]
        copies = brute_mix(rows)
        want = Counter((i, len(BLANK.findall(t or "")), copies[n]) for n, (i, s, t) in enumerate(rows))
        assert Counter((r.doc_id, r.size, r.copies) for r in mixing.mix_report(docs).collect()) == want
        # the mixture comes in the order of finish times
        times = {(r.doc_id, r.size): r.finish for r in mixing.mix_report(docs).collect()}
        first = {}
        for at, r in enumerate(mixing.mixed(docs).collect()):
            first.setdefault((r.doc_id, len(BLANK.findall(r.text or ""))), at)
        got = [times[k] for k in sorted(first, key=first.get)]
        assert got == sorted(got)


def test_mixing(odd_docs, no_docs, small_docs):
    for docs in (odd_docs, small_docs):
        got = mixing.mix_report(docs).collect()
        again = mixing.mix_report(docs).collect()
        assert Counter(map(tuple, got)) == Counter(map(tuple, again))
        sizes = Counter(len(BLANK.findall(t or "")) for _, t in rows_of(docs))
        assert Counter(r.size for r in got) == sizes
        total, largest = sum(r.size for r in got), max(r.size for r in got)
        assert total - largest <= sum(r.taken for r in got) <= total
        assert all(r.taken in (0, r.size, 2 * r.size, 3 * r.size) for r in got)
        assert mixing.mixed(docs).count() == sum(r.copies for r in got)
        assert all((r.finish is None) == (r.size == 0) for r in got)
        assert mixing.mixed(docs).columns == docs.columns
    assert mixing.mix_report(no_docs).count() == 0 and mixing.mixed(no_docs).count() == 0


def test_mix_targets(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 100), (None, 500)], "source string, size long")
    got = {r.source: r.target for r in mixing.source_targets(sizes).collect()}
    # a is full at 30; the rest, 1580, goes by 2 : 1 : 5, where c (300 at most) gets 197.5
    assert got["a"] == 30 and got["b"] == pytest.approx(395) and got["c"] == pytest.approx(197.5) and got[None] == pytest.approx(987.5)


def brute_base(text):
    out = []
    for kind, rx in enumerate((r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]")):
        for m in re.finditer(rx, text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = kind == 0 or kind == 1 and all(int(p) <= 255 for p in m[0].split(".")) or kind == 3 and 9 <= len(digits) <= 15
            if kind == 2 and 12 <= len(digits) <= 19:
                ok = sum(sum(divmod(int(d) * (1 + i % 2), 10)) for i, d in enumerate(digits[::-1])) % 10 == 0
            if ok:
                out.append((m.start(), kind, m.end()))
    return sorted(out)


def test_personal_data(spark, odd_docs, no_docs, small_docs):
    rng = random.Random(2)
    for _ in range(400):
        text = "".join(rng.choice(["a", "b.c", "@", "@x.org", ".", "1", "42", "+49 ", "-", " ", "256", "4111 1111 1111 1111", "10.0.0.1", "é", "(0)"]) for _ in range(rng.randrange(30)))
        assert personal_data.base_spans(text) == brute_base(text)
    for docs in (odd_docs, small_docs):
        want = Counter((i, hashlib.sha256(",".join(f"{personal_data.KINDS[k]}:{s}:{e}" for s, k, e in brute_base(t or "")).encode()).hexdigest()) for i, t in rows_of(docs))
        assert Counter((r.doc_id, r.base_sha256) for r in personal_data.personal_data_report(docs).collect()) == want
    assert personal_data.personal_data_report(no_docs).count() == 0


def test_contexts_find_unseen_identifiers(spark):
    rows = [(i, f"please write to contact: user{i}@mail.org today") for i in range(20)] + [(100, "please write to contact: ID-7781-2230 today"), (101, "the parcel number AB1234567 came")]
    got = {r.doc_id: r.spans for r in personal_data.personal_data_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[100] == "id:25:37" and got[101] == "" and got[3].startswith("email:25:")
    cut = {r.doc_id: r.text for r in personal_data.redacted(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert cut[100] == "please write to contact: [id] today"


def test_discovered_instances_induce_patterns(spark):
    rows = [(i, f"please write to contact: user{i}@mail.org today") for i in range(30)]
    for i in range(8):
        rows += [(100 + i, f"please write to contact: ID-7781-22{i}x now"), (200 + i, f"his account number ID-7781-22{i}x is old")]
    rows += [(300, "her account number ID-9900-31x was new"), (301, "the parcel label ID-9900-44x came")]
    # seeds that share one word and the form only, on either side
    rows += [(400 + i, f"w{i} address 10.0.0.{100 + i} v{i}") for i in range(30)] + [(450, "that address 10.0.0.999 again"), (451, "that place 10.0.0.998 again")]
    rows += [(500 + i, f"q{i} 77.0.{100 + i}.10 joined") for i in range(30)] + [(550, "there 77.0.999.10 joined")]
    got = {r.doc_id: r.spans for r in personal_data.personal_data_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[300] == "id:19:30" and got[301] == ""
    assert got[450] == "id:13:23" and got[451] == "" and got[550] == "id:6:17"


def brute_trusted(rows, rule):
    """(pattern, instance, known) rows: trusted patterns and scores, by plain loops."""
    edges = defaultdict(dict)
    for p, i, known in rows:
        edges[p][i] = max(known, edges[p].get(i, 0.0))
    trusted = {}
    for _ in range(rule.rounds):
        reached = defaultdict(float)
        for p, score in trusted.items():
            for i in edges[p]:
                reached[i] = max(reached[i], score)
        after = {}
        for p, instances in edges.items():
            scores = [max(known, reached[i]) for i, known in instances.items()]
            score = sum(scores) / (len(scores) + 1)
            if score >= rule.min_score and sum(x >= rule.min_score for x in scores) >= rule.min_seeds:
                after[p] = score
        trusted = after
    return trusted


def test_pattern_scores_brute(spark):
    rng = random.Random(8)
    for rule in (personal_data.ContextRule(), personal_data.ContextRule(min_seeds=2, min_score=0.4, rounds=5)):
        rows = []
        for p in range(60):
            share = rng.random()
            rows += [(f"p{p}", rng.randrange(300), rng.choice([1.0, 0.8]) if rng.random() < share else 0.0) for _ in range(rng.randrange(1, 30))]
        got = {r.pattern: r.score for r in personal_data.trusted_patterns(spark.createDataFrame(rows, "pattern string, instance long, known double"), rule).collect()}
        want = brute_trusted(rows, rule)
        assert want and got.keys() == want.keys() and all(got[p] == pytest.approx(want[p]) for p in want)


def test_planted_secrets_are_found(spark, sf):
    """Keys, passwords and tokens of the documents table: at least nine in ten are marked, and so is little else."""
    form = re.compile(r'token = "([0-9a-f]{40})"|(AKIA[A-Z0-9]{16})|password=([0-9a-f]{18})')
    docs = spark.read.parquet(f"{os.path.dirname(sf)}/sf0.1/documents.parquet")
    spans = {r.doc_id: {tuple(map(int, x.split(":")[1:])) for x in r.spans.split(",") if x.split(":")[0] in ("key", "id")} for r in personal_data.personal_data_report(docs).collect()}
    planted = {i: {m.span(m.lastindex) for m in form.finditer(t or "")} for i, t in rows_of(docs)}
    n = sum(map(len, planted.values()))
    hit, told = sum(len(planted[i] & spans[i]) for i in planted), sum(map(len, spans.values()))
    assert n > 5 and hit >= 0.9 * n and hit >= 0.9 * told


def test_secrets_in_contexts(spark):
    rng = random.Random(3)
    digits = lambda n: "1a" + "".join(rng.choice("0123456789abcdef") for _ in range(n - 2))
    rows = [(i, f"r{i} secret={digits(20)} q{i}") for i in range(12)] + [(20, "r secret=hunter.two q"), (21, "x colour=hunter.two q"), (22, f"see {digits(40)} there"), (23, "an ASIAABCDEFGH12345678 b"), (24, "xASIAABCDEFGH12345678 b")]
    rows += [(30 + i, f"note: word{'abcdefghijkl'[i]}") for i in range(12)] + [(50, "y" * 100_000 + "=" * 1000 + " 1234567"), (51, None), (20, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r.doc_id, r.spans, r.n_key, r.n_id, r.n_spans) for r in personal_data.personal_data_report(docs).collect()]
    assert (20, "id:9:19", 0, 1, 1) in got and (20, "", 0, 0, 0) in got and (23, "key:3:23", 1, 0, 1) in got
    assert all(not x[1] for x in got if x[0] in (21, 22, 24, 51) or x[0] >= 30) and sum(x[3] for x in got) == 13 and len(got) == len(rows)
    cut = Counter((r.doc_id, r.text) for r in personal_data.redacted(docs).collect())
    assert cut[(20, "r secret=[id] q")] == 1 and cut[(20, None)] == 1 and sum(cut.values()) == len(rows)


def test_redaction_of_repeated_rows(spark):
    rows = [(1, "write to a.b@mail.org"), (1, "no data here"), (1, "write to a.b@mail.org"), (None, "ip 10.0.0.1"), (None, "")]
    cut = Counter((r.doc_id, r.text) for r in personal_data.redacted(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert cut == Counter([(1, "write to [email]"), (1, "no data here"), (1, "write to [email]"), (None, "ip [ip]"), (None, "")])


def brute_fingerprint(text):
    ws = BLANK.findall((text or "").translate(FOLD))
    shingles = [" ".join(ws[i : i + 3]) for i in range(len(ws) - 2)] or ([" ".join(ws)] if ws else [])
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum((h >> b) & 1 for h in hashes) > len(hashes))


def brute_components(items, bits=2):
    """items: (doc_id, fingerprint); the smallest id of each fingerprint's component."""
    fps = sorted({f for _, f in items})
    root = {f: f for f in fps}

    def find(f):
        while root[f] != f:
            f = root[f]
        return f

    for i, a in enumerate(fps):
        for b in fps[:i]:
            if (a ^ b).bit_count() <= bits:
                root[find(a)] = find(b)
    least = {}
    for i, f in items:
        if i is not None:
            least[find(f)] = min(i, least.get(find(f), i))
    return Counter((i, f"{f:016x}", least.get(find(f))) for i, f in items)


@pytest.mark.parametrize("limit", [4096, 3])
def test_simhash(odd_docs, no_docs, small_docs, limit):
    rule = simhash.SimHashRule(bucket_limit=limit)
    for docs in (odd_docs, small_docs):
        want = brute_components([(i, brute_fingerprint(t)) for i, t in rows_of(docs)])
        assert Counter(map(tuple, simhash.simhash_report(docs, rule).collect())) == want
    assert simhash.simhash_report(no_docs, rule).count() == 0
    assert simhash.one_of_each_group(odd_docs, rule).columns == odd_docs.columns


def test_simhash_folds_ascii_capitals(spark, odd_docs, small_docs):
    text = "the quick brown fox jumps over a lazy dog and naïve élan near the old mill"
    rows = [(1, text), (2, text.translate({v: k for k, v in FOLD.items()})), (3, "The " + text[4:]), (4, text.upper()), (5, "Z"), (6, "z")]
    for docs in (spark.createDataFrame(rows, "doc_id long, text string"), odd_docs, small_docs):
        want = brute_components([(i, brute_fingerprint(t)) for i, t in rows_of(docs)])
        assert Counter(map(tuple, simhash.simhash_report(docs).collect())) == want
    got = {r.doc_id: r for r in simhash.simhash_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [got[i].component_id for i in (1, 2, 3, 5, 6)] == [1, 1, 1, 5, 5]
    assert got[4].fingerprint != got[1].fingerprint  # letters beyond ASCII stay as they are


@pytest.mark.parametrize("limit", [4096, 20])
def test_simhash_clusters(spark, limit):
    rng = random.Random(9)
    fps = set()
    for _ in range(6):
        centre = rng.getrandbits(64)
        for _ in range(60):
            fps.add(centre ^ sum(1 << b for b in rng.sample(range(12), rng.randrange(4))))
    fps |= {rng.getrandbits(64) for _ in range(200)}
    signed = [(f - (1 << 64) if f >> 63 else f,) for f in sorted(fps)]
    rule = simhash.SimHashRule(bucket_limit=limit)
    df = spark.createDataFrame(signed, "fp long")
    roots = {r.node: r.root for r in simhash.connected(simhash.links(df, rule)).collect()}
    groups = defaultdict(set)
    for (f,) in signed:
        groups[roots.get(f, f)].add(f % (1 << 64))
    want = defaultdict(set)
    for (i, _, c), _n in brute_components([(f, f) for f in fps]).items():
        want[c].add(i)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, want.values()))


@pytest.mark.parametrize("hub", [1000, 2])
def test_components_with_hubs(spark, monkeypatch, hub):
    monkeypatch.setattr(simhash, "HUB", hub)
    rng = random.Random(6)
    edges = [(5, i) for i in range(100, 160)] + [(900, i) for i in range(300, 340)] + [(i, i + 1) for i in range(400, 420)] + [(rng.randrange(500, 700), rng.randrange(500, 700)) for _ in range(80)] + [(160, 340), (159, 301)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = sorted((find(a), find(b)))
        root[y] = x
    got = {r.node: r.root for r in simhash.connected(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in list(root) if find(x) != x}


def test_threshold_allocation():
    cost, chosen = simhash.allocate([{-1: 0, 0: 5, 1: 20, 2: 99}, {-1: 0, 0: 100, 1: 300, 2: 900}], 1)
    assert chosen == [2, -1] and cost == 99 and sum(chosen) == 1


def test_licences(odd_docs, no_docs, small_docs):
    for docs in (odd_docs, small_docs):
        got = licences.licence_report(docs).collect()
        want = Counter()
        for i, t in rows_of(docs):
            ws, at, labels = ALNUM.findall((t or "").translate(FOLD)), [], set()
            for phrase, label in licences.BASE_PHRASES.items():
                p = phrase.split()
                found = [k for k in range(len(ws)) if ws[k : k + len(p)] == p]
                at += found
                labels |= {label} if found else set()
            want[(i, len(ws), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(labels)))] += 1
        assert Counter((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in got) == want
        assert all(set(r.base_labels.split(",")) - {""} <= set(r.labels.split(",")) and 0 <= r.score <= 1 for r in got)
    assert licences.licence_report(no_docs).count() == 0


def test_licence_templates_are_found(spark):
    text, _ = licences.TEMPLATES["mit-grant"]
    rows = [(1, f"some words before: {text.title()}!"), (2, text.replace("charge", "cost")), (3, "permission to enter is hereby free")] + [(i, "plain prose of the day") for i in range(10, 40)]
    got = {r.doc_id: (r.labels, r.score) for r in licences.licence_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] == ("mit-grant", 1.0) and got[2] == ("", 0.0) and got[3] == ("", 0.0)


def brute_licences(text, templates=licences.TEMPLATES):
    """Labels of all templates whose key phrase stands in its place and that match well enough, tried at every place."""
    ws, out = ALNUM.findall(text.translate(FOLD)), set()
    for label, (words, key) in templates.items():
        words, key = words.split(), key.split()
        at = next(i for i in range(len(words)) if words[i : i + len(key)] == key)
        for k in range(len(ws)):
            start = k - at
            if ws[k : k + len(key)] == key and sum(0 <= start + o < len(ws) and ws[start + o] == w for o, w in enumerate(words)) >= 0.7 * len(words):
                out.add(label)
    return out


def test_licences_of_a_bundle(spark, small_docs):
    bundle = "\n\n".join(f"Part {i}. {text.capitalize()}." for i, (text, _) in enumerate(licences.TEMPLATES.values()))
    rows = [(1, bundle)] + [(10 + i, text) for i, (text, _) in enumerate(licences.TEMPLATES.values())]
    docs = spark.createDataFrame(rows, "doc_id long, text string").unionByName(small_docs.select("doc_id", "text").filter("doc_id > 100"))
    got = {r.doc_id: set(r.labels.split(",")) - set(r.base_labels.split(",")) - {""} for r in licences.licence_report(docs).collect()}
    assert got[1] == set(licences.TEMPLATES)
    for i, t in rows_of(docs):
        assert got[i] == brute_licences(t or ""), i


def test_licence_notices(spark, small_docs):
    rows = [
        ("This work is licensed under the GNU General Public License, version 3.", "gpl-3-notice,gpl-notice"), ("Licensed under the GNU Lesser General Public License, version 2.1.", "lgpl-2.1-notice,lgpl-notice"),
        ("Licensed under the GNU Affero General Public License", "agpl-notice"), ("Licensed under CC BY 4.0", "cc-by-4.0-notice"), ("Licensed under CC BY-SA 3.0.", "cc-by-sa-3.0-notice"),
        ("licensed under a Creative Commons Attribution-ShareAlike 4.0 International License", "cc-by-sa-4.0-full-notice"), ("Licensed under the BSD 3-Clause License", "bsd-3-notice"), ("the general public has a license", ""),
    ]
    docs = spark.createDataFrame([(i, f"Some words. {t}") for i, (t, _) in enumerate(rows)], "doc_id long, text string")
    got = {r.doc_id: r.labels for r in licences.licence_report(docs).collect()}
    assert [got[i] for i in range(len(rows))] == [x for _, x in rows]
    # every licence line of the documents table has a label
    told = {r.doc_id: r.labels for r in licences.licence_report(small_docs).collect()}
    lines = [i for i, t in rows_of(small_docs) if re.search(r"(licensed|released) under ", t or "", re.IGNORECASE)]
    assert lines and all(told[i] for i in lines)


def brute_passages(items, width=13):
    first = {}
    for i, t in items:
        ws = BLANK.findall(t or "")
        for k in range(len(ws) - width + 1):
            g = tuple(ws[k : k + width])
            if i is not None:
                first[g] = min(i, first.get(g, i))
    out = Counter()
    for i, t in items:
        ws = BLANK.findall(t or "")
        gone = set()
        for k in range(len(ws) - width + 1):
            if i is not None and first[tuple(ws[k : k + width])] < i:
                gone.update(range(k, k + width))
        kept = [w for k, w in enumerate(ws) if k not in gone]
        out[(i, len(ws), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())] += 1
    return out


@pytest.mark.parametrize(("hot", "words"), [(20_000, 400_000), (1, 50)])
def test_passages(odd_docs, no_docs, small_docs, hot, words):
    rule = substring_dedup.PassageRule(hot_documents=hot, shard_words=words)
    for docs in (odd_docs, small_docs):
        assert Counter(map(tuple, substring_dedup.passage_report(docs, rule).collect())) == brute_passages(rows_of(docs))
    assert substring_dedup.passage_report(no_docs, rule).count() == 0
    assert substring_dedup.without_repeats(small_docs, rule).count() == small_docs.count()


def test_passages_of_repeated_ids(spark):
    """Rows that share a doc_id are judged each on its own text."""
    w, tail, other = (" ".join(f"{c}{i}" for i in range(n)) for c, n in (("w", 30), ("t", 20), ("o", 30)))
    rows = [(1, w), (2, f"{w} {tail}"), (2, other), (2, f"{tail} {other}"), (3, other), (3, w), (3, None), (3, w), (None, w), (4, f"{tail} x {w}")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for hot in (20_000, 1):
        rule = substring_dedup.PassageRule(hot_documents=hot)
        assert Counter(map(tuple, substring_dedup.passage_report(docs, rule).collect())) == brute_passages(rows)
    cut = Counter((r.doc_id, r.text) for r in substring_dedup.without_repeats(docs).collect())
    assert cut == Counter([(1, w), (2, tail), (2, other), (2, f"{tail} {other}"), (3, ""), (3, ""), (3, None), (3, ""), (None, w), (4, "x")])


def test_fm_index_matches():
    from evencut.llm.fm_index import FMIndex

    rng = random.Random(4)
    segments = [[rng.randrange(3) for _ in range(rng.randrange(1, 12))] for _ in range(12)]
    sizes = [len(s) for s in segments]
    symbols = np.array([x for s in segments for x in s])
    stop = np.repeat(np.cumsum(sizes), sizes)
    starts = np.repeat(np.cumsum(sizes) - sizes, sizes)
    length, low, high = FMIndex(symbols, stop, starts, 3).matches(symbols, starts, 5, least=2)
    k = 0
    for s in segments:
        for e in range(1, len(s) + 1):
            def occurrences(n, s=s, e=e):
                return sum(t[i : i + n] == s[e - n : e] for t in segments for i in range(len(t) - n + 1))

            want = max((n for n in range(1, min(e, 5) + 1) if occurrences(n) >= 2), default=0)
            assert length[k] == want and (not want or high[k] - low[k] == occurrences(want))
            k += 1


def test_shard_search():
    rng = random.Random(1)
    for _ in range(60):
        base = [b"%d" % rng.randrange(40) for _ in range(60)]
        segments = set()
        for _ in range(12):
            a = rng.randrange(50)
            segments.add((*([b"%d" % rng.randrange(40) for _ in range(5)] if rng.random() < 0.5 else ()), *base[a : a + rng.randrange(4, 30)]))
        segments = sorted(segments)
        docs = np.array([rng.randrange(100) for _ in segments])
        seen = defaultdict(list)
        for s, d in zip(segments, docs, strict=True):
            for i in range(len(s) - 4):
                seen[s[i : i + 5]].append(d)
        last = docs + np.array([rng.randrange(3) for _ in segments])
        for s, d, z, found in zip(segments, docs, last, substring_dedup.search_shard([b" ".join(s) for s in segments], docs, last, 5), strict=True):
            got = {x: least for a, b, least in found for x in range(a, b)}
            assert got == {i: min(seen[s[i : i + 5]]) for i in range(len(s) - 4) if min(seen[s[i : i + 5]]) < z}
            assert d <= z


def test_classifier(spark, sf, odd_docs, no_docs):
    rows = [(i, "plain words of prose, as usual. " * (5 + i % 7) + str(i)) for i in range(200)] + [(i, "junk### $$$ noise*** " * (5 + i % 5) + str(i)) for i in range(200, 300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 200), None) for i, _ in rows] + [(None, 1, 1), (5, None, 1), (6, 1, 1)], "doc_id long, quality int, score int")
    got = quality_classifier.quality_scores(docs, labels).collect()
    assert len(got) == 300 and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    assert all((r.predicted == 1) == (r.score >= 0.3) == (r.doc_id < 200) for r in got)
    assert all(0 <= r.score <= 1 for r in quality_classifier.quality_scores(odd_docs, labels).collect())
    assert all(0 <= r.score <= 1 for r in quality_classifier.quality_scores(odd_docs, labels.filter("false")).collect())
    assert quality_classifier.quality_scores(no_docs, labels).count() == 0


def test_held_out_labels_never_teach(spark):
    docs = spark.createDataFrame([(i, f"text {'!' * (i % 3)} {i}") for i in range(60)], "doc_id long, text string")
    labels = [(i, i % 2) for i in range(60)]
    flipped = [(i, 1 - y if zlib.crc32(str(i).encode()) % 5 == 0 else y) for i, y in labels]
    a, b = (sorted(map(tuple, quality_classifier.quality_scores(docs, spark.createDataFrame(x, "doc_id long, quality int")).collect())) for x in (labels, flipped))
    assert [x[:2] for x in a] == [x[:2] for x in b] and np.allclose([x[2] for x in a], [x[2] for x in b])


def plain_discriminant(x, y, rule):
    """Class log densities by inverse matrices and determinants, as a function of new rows."""
    d, centre, scale = x.shape[1], x.mean(axis=0), np.maximum(x.std(axis=0), 1e-6)
    z = (x - centre) / scale
    covs = [np.cov(z[y == c].T, bias=True) for c in (0, 1)]
    pooled = sum((y == c).mean() * covs[c] for c in (0, 1))

    def logs(new):
        new, out = np.clip((new - centre) / scale, -8, 8), []
        for c in (0, 1):
            n = (y == c).sum()
            a = min(1.0, rule.shrinkage + d / (d + n + 1))
            cov = (1 - a) * covs[c] + a * (0.9 * pooled + 0.1 * np.eye(d)) + rule.ridge * np.eye(d)
            off = new - z[y == c].mean(axis=0)
            out.append(math.log((n + 1) / (len(y) + 2)) - 0.5 * np.linalg.slogdet(cov)[1] - 0.5 * np.einsum("ij,jk,ik->i", off, np.linalg.inv(cov), off))
        return out

    return lambda new: 1 / (1 + np.exp(np.clip((a := logs(new))[0] - a[1], -700, 700)))


def test_classifier_brute(spark, sf):
    """Scores of the documents table against a plain discriminant, and the ranking of labelled rows that taught nothing."""
    folder = f"{os.path.dirname(sf)}/sf0.1"
    docs, labels = (spark.read.parquet(f"{folder}/{n}.parquet") for n in ("documents", "labels"))
    got = {r.doc_id: r for r in quality_classifier.quality_scores(docs, labels).collect()}
    rows = [(i, t) for i, t in rows_of(docs)]
    x = np.concatenate([quality_classifier.features_of([(t or "").encode() for _, t in rows[a : a + 1000]]) for a in range(0, len(rows), 1000)])
    at = {i: n for n, (i, _) in enumerate(rows)}
    known = {r.doc_id: r.quality for r in labels.collect() if r.quality is not None}
    out = {i for i in known if zlib.crc32(str(i).encode()) % 5 == 0}
    teach = [i for i in known if i not in out and i in at]
    score = plain_discriminant(x[[at[i] for i in teach]], np.array([known[i] for i in teach]), quality_classifier.ClassifierRule())(x)
    assert all(abs(got[i].score - score[n]) < 1e-6 for i, n in at.items())
    good, bad = ([got[i].score for i in out if i in got and known[i] == c] for c in (1, 0))
    auc = np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad])
    assert len(good) > 10 and len(bad) > 10 and auc >= 0.95
