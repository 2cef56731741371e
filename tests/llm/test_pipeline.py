"""The pipeline against a brute-force version of its stages."""

import random
from collections import Counter

import corpus_pipeline
from evencut.llm import mixing
from evencut.llm.quality_rules import RepetitionRules
from evencut.llm.simhash import SimilarityRule, _shingle_set, one_of_each_group
from tests.llm.test_operators import brute_components, brute_contamination, brute_fingerprint, brute_quality, jump, rows_of


def brute_survivors(rows):
    """Smallest ids of the groups linked by fingerprints of at most 2 differing bits or 5-word shingles of similarity 0.8."""
    fps = {i: brute_fingerprint(t) for i, t in rows}
    sets = {i: {tuple(ws[k : k + 5]) for k in range(max(1, len(ws) - 4))} for i, t in rows for ws in [t.split()]}
    root = {i: i for i, _ in rows}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(root)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            common = len(sets[i] & sets[j])
            if (fps[i] ^ fps[j]).bit_count() <= 2 or common >= 0.8 * (len(sets[i]) + len(sets[j]) - common):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i for i in ids if find(i) == i}


def repeats_beyond(text, most):
    """Whether some run of more than ``most`` words stands twice in the text."""
    ws = (text or "").split()
    runs = [tuple(ws[i : i + most + 1]) for i in range(len(ws) - most)]
    return len(set(runs)) < len(runs)


def test_near_copies(spark):
    rng = random.Random(1)
    rows = []
    for g in range(12):
        ws = [f"w{rng.randrange(10_000)}" for _ in range(rng.choice([60, 300]))]
        for c in range(8):
            new = list(ws)
            for _ in range(rng.choice([0, 1, 2, 5, 12])):
                new[rng.randrange(len(new))] = f"x{rng.randrange(10_000)}"
            rows.append((g * 8 + c, " ".join(new)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for rule in (SimilarityRule(), SimilarityRule(chunk=2, rounds=1), SimilarityRule(block=3, rounds=0), SimilarityRule(rounds=20)):
        assert {r.doc_id for r in one_of_each_group(docs, similarity=rule).collect()} == brute_survivors(rows)
    only = {i for i, _, c in brute_components([(i, brute_fingerprint(t)) for i, t in rows]) if i == c}
    assert {r.doc_id for r in one_of_each_group(docs, similarity=None).collect()} == only


def test_near_copies_in_capitals(spark):
    rng = random.Random(2)
    base = [" ".join(f"w{rng.randrange(10_000)} part" for _ in range(60)) for _ in range(4)]
    rows = [(g * 10 + c, t) for g, b in enumerate(base) for c, t in enumerate((b, b.upper(), b.title()))]
    # one word of a copy in capitals changed
    rows += [(g * 10 + 3, " ".join(w if k != 40 else "other" for k, w in enumerate(b.upper().split()))) for g, b in enumerate(base)]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()) == [0, 10, 20, 30]
    a, b = (_shingle_set(t.encode(), 5) for t in (base[0], base[0].upper()))
    assert a.tolist() == b.tolist()


def test_stages(spark, sf, odd_docs):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rules = RepetitionRules()
    frames = [docs]
    for name, stage in corpus_pipeline.STAGES:
        frames.append(stage(spark, frames[-1], sf).cache())
        assert name == "shards" or frames[-1].columns == docs.columns
    rows = [rows_of(f) for f in frames]
    kept = {i for i, t in rows[0] if not (q := brute_quality(t, rules))[5] and q[6] <= rules.max_covered_share * q[0] and not repeats_beyond(t, rules.max_repeat_words)}
    assert {i for i, _ in rows[1]} == kept
    assert {i for i, _ in rows[2]} == brute_survivors(rows[1])
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert sorted(rows[3]) == sorted((i, t) for i, t in rows[2] if not brute_contamination(t, bench)[-1])
    copies = {r.doc_id: r.copies for r in mixing.mix_report(frames[3]).collect()}
    assert Counter(i for i, _ in rows[4]) == Counter({i: n for i, n in copies.items() if n})
    last = frames[5].collect()
    assert len(last) == len(rows[4]) and all(r.shard == jump(r.doc_id, 8) for r in last)
    for s in range(8):
        slots = sorted(r.slot for r in last if r.shard == s)
        assert slots == list(range(len(slots)))


def test_odd_and_empty_rows(spark, sf, odd_docs, no_docs):
    clash = odd_docs.selectExpr("*", "1 as _row", "2 as _id", "3 as _h", "4 as _place", "5 as shard", "6 as _text_hash", "7 as key", "8 as _ticket")
    for docs in (odd_docs, no_docs, clash):
        names = [c for c in docs.columns if c not in ("shard", "slot")]
        for _, stage in corpus_pipeline.STAGES:
            docs = stage(spark, docs, sf)
        docs.count()
        assert docs.columns == [*names, "shard", "slot"]


def test_run(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.count() > 0 and {"doc_id", "text", "shard", "slot"} <= set(out.columns)
