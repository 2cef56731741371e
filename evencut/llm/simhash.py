"""SimHash near-duplicates with the generalised pigeonhole principle.

The 64 bits are dealt to m parts so that correlated bits share a part. If two fingerprints differ in at most r
bits and thresholds t_i (-1 or more) sum to r - m + 1, some part i has at most t_i differing bits. Thresholds are
chosen by dynamic programming on the estimated cost of each part: the keys it needs and the candidates that meet.
Candidates meet under the masked bits, are verified there, and leave as links of a spanning forest, never as
all pairs. Meeting places that outgrow a task are split by pigeonhole again, without loss, before anything meets there.

Texts whose word shingles have a Jaccard similarity of 0.8 differ in about 10 of 64 bits; no split of 64 bits is
selective at the radius that would catch them. ``similar_links`` therefore finds those by keys of least shingle
hashes, and verifies each link on the shingle sets.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import FOLD_BYTES, durable, pick, slices, text_bytes

BITS = 64


@dataclass(frozen=True)
class SimHashRule:
    """``bucket_limit``: fingerprints that meet under one key are verified in one task up to this number, else dealt anew."""

    shingle_words: int = 3
    max_bits: int = 2
    seed: int = 42
    bucket_limit: int = 4096
    key_cost: float = 1.0
    candidate_cost: float = 0.2


def fingerprint_values(texts: list[bytes], rule: SimHashRule) -> np.ndarray:
    """uint64 fingerprints: a bit is 1 if it is set in over half of the hashes of the shingles, A-Z folded; no word, no bit."""
    digest, seed, size = xxhash.xxh64_intdigest, rule.seed, rule.shingle_words
    hashes, counts = [], np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        ws = t.translate(FOLD_BYTES).split()
        if not ws:
            continue
        if len(ws) <= size:
            hashes.append(digest(b" ".join(ws), seed))
            counts[i] = 1
        else:
            hashes += [digest(b" ".join(p), seed) for p in zip(*(ws[k:] for k in range(size)), strict=False)]
            counts[i] = len(ws) - size + 1
    out = np.zeros(len(texts), np.uint64)
    full = np.flatnonzero(counts)
    if len(full):
        h = np.array(hashes, np.uint64)
        starts = (np.cumsum(counts) - counts)[full]
        for b in range(BITS):
            set_ = np.add.reduceat((h >> np.uint64(b)) & np.uint64(1), starts, dtype=np.int64)
            out[full] |= (2 * set_ > counts[full]).astype(np.uint64) << np.uint64(b)
    return out


def fingerprints(docs: DataFrame, rule: SimHashRule = SimHashRule()) -> DataFrame:
    """(doc_id, fp) for each row of ``docs`` (doc_id, text); fp is the fingerprint as a signed long. Null and empty texts: 0."""

    def run(batches):
        for batch in slices(batches):
            texts = [t or b"" for t in text_bytes(batch.column(1))]
            parts, start, held = [], 0, 0
            for i, t in enumerate(texts):  # few megabytes at a time, or one text
                held += len(t)
                if held > 1_500_000 or i + 1 == len(texts):
                    parts.append(fingerprint_values(texts[start : i + 1], rule))
                    start, held = i + 1, 0
            fp = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp.view(np.int64))], names=["doc_id", "fp"])

    return pick(docs, "doc_id", "text").selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, fp long")


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def bit_moments(fps: DataFrame) -> tuple[float, np.ndarray]:
    """Number of fingerprints and, for each pair of bits, how often both are set. The driver gets 64 x 64 numbers."""

    def run(batches):
        total, n = np.zeros((BITS, BITS)), 0
        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for at in range(0, len(fp), 65_536):
                x = ((fp[at : at + 65_536, None] >> np.arange(BITS, dtype=np.uint64)) & np.uint64(1)).astype(np.float32)
                total += x.T @ x
                n += len(x)
        i, j = np.divmod(np.arange(BITS * BITS), BITS)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(i, -1)), pa.array(np.append(j, -1)), pa.array(np.append(total.ravel(), n))], names=["i", "j", "v"])

    out, n = np.zeros((BITS, BITS)), 0.0
    for i, j, v in fps.select("fp").mapInArrow(run, "i long, j long, v double").groupBy("i", "j").agg(F.sum("v")).collect():
        if i < 0:
            n = v
        else:
            out[i, j] = v
    return n, out


def correlated_parts(n: float, moments: np.ndarray, m: int) -> list[list[int]]:
    """Deals the bits to m parts of nearly equal size; each part grows by the bit most correlated with it."""
    p = np.diag(moments) / max(n, 1)
    cov = moments / max(n, 1) - np.outer(p, p)
    sd = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    corr = np.abs(cov / np.outer(sd, sd))
    np.fill_diagonal(corr, 0)
    left, parts = set(range(BITS)), []
    for k in range(m):
        size = len(left) // (m - k)
        first = max(left, key=lambda b: (corr[b, list(left)].sum(), -b))
        part = [first]
        left.remove(first)
        while len(part) < size:
            best = max(left, key=lambda b: (corr[b, part].mean(), -b))
            part.append(best)
            left.remove(best)
        parts.append(sorted(part))
    return parts


def _keys_needed(width: int, threshold: int) -> int:
    """Masks that let all pairs within ``threshold`` differing bits of a part meet."""
    return 0 if threshold < 0 else int(np.prod([width - i for i in range(threshold)]) / np.prod([i + 1 for i in range(threshold)])) if threshold else 1


def allocate(costs: list[dict[int, float]], total: int) -> tuple[float, list[int]]:
    """Thresholds, one for each part, of the given sum and least cost, by dynamic programming over the parts."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for part in costs:
        after: dict[int, tuple[float, list[int]]] = {}
        for spent, (cost, chosen) in best.items():
            for t, c in part.items():
                if spent + t not in after or cost + c < after[spent + t][0]:
                    after[spent + t] = (cost + c, [*chosen, t])
        best = after
    return best.get(total, (float("inf"), []))


def meeting_masks(fps: DataFrame, rule: SimHashRule) -> list[int]:
    """Bit masks under which all pairs within ``max_bits`` must agree at least once, for the cheapest split."""
    n, moments = bit_moments(fps)
    p = np.diag(moments) / max(n, 1)
    differ = np.clip(2 * p * (1 - p), 0, 0.5)
    odds = differ / (1 - differ)
    layouts = {m: correlated_parts(n, moments, m) for m in range(1, rule.max_bits + 2)}
    masks = {(m, k): sum(1 << b for b in part) for m, parts in layouts.items() for k, part in enumerate(parts)}
    keyed = fps.select(F.explode(F.array(*[F.struct(F.lit(m * 100 + k).alias("part"), F.col("fp").bitwiseAND(F.lit(_signed(x)).cast("long")).alias("value")) for (m, k), x in masks.items()])).alias("x")).select("x.*")
    met = {r[0]: float(r[1]) for r in keyed.groupBy("part", "value").count().groupBy("part").agg(F.sum(F.expr("cast(count as double) * (count - 1) / 2"))).collect()}
    choice = (float("inf"), [], 1)
    for m, parts in layouts.items():
        costs = []
        for k, part in enumerate(parts):
            cost = {-1: 0.0}
            for t in range(rule.max_bits + 1):
                more = 1.0
                for step in range(1, t + 1):  # candidates in a wider ball, if bits were independent
                    more += float(odds[part].sum() ** step) / step
                cost[t] = rule.key_cost * n * _keys_needed(len(part), t) + rule.candidate_cost * met.get(m * 100 + k, 0.0) * more * max(1, _keys_needed(len(part), t) // max(1, len(part)))
            costs.append(cost)
        cost, chosen = allocate(costs, rule.max_bits - m + 1)
        if cost < choice[0]:
            choice = (cost, chosen, m)
    out = []
    for part, t in zip(layouts[choice[2]], choice[1], strict=True):
        if t >= 0:
            whole = sum(1 << b for b in part)
            out += [whole & ~sum(1 << b for b in gone) for gone in combinations(part, t)]
    return out


def _roots(fp: np.ndarray, max_bits: int) -> np.ndarray:
    """For each of the distinct fingerprints, the smallest index of its connected group."""
    n = len(fp)
    root, rest = np.arange(n), np.arange(n)
    while len(rest):
        first, rest = rest[0], rest[1:]
        wave = [first]
        while wave and len(rest):
            near = np.bitwise_count(fp[rest] ^ fp[wave.pop()]) <= max_bits
            if near.any():
                found = rest[near]
                root[found] = first
                wave += list(found)
                rest = rest[~near]
    return root


def _meet(rows: DataFrame, rule: SimHashRule) -> DataFrame:
    """(a, b) links from (mask, fp) rows: each fp to the smallest of its group under a mask. No place has more rows than a task may hold."""
    bits = rule.max_bits

    def run(batches):
        open_key, held = None, []  # the group that may go on in the next batch
        out: list[tuple[np.ndarray, np.ndarray]] = []

        def close():
            if open_key is not None:
                fp = np.unique(np.concatenate(held))
                if len(fp) > 1:
                    root = _roots(fp, bits)
                    at = np.flatnonzero(root != np.arange(len(fp)))
                    out.append((fp[at].view(np.int64), fp[root[at]].view(np.int64)))

        def emit():
            a, b = (np.concatenate(x) if out else np.zeros(0, np.int64) for x in (zip(*out, strict=True) if out else ((), ())))
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            mask, fp = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            if not len(fp):
                continue
            value, fp = mask & fp, fp.view(np.uint64)
            edge = np.flatnonzero((mask[1:] != mask[:-1]) | (value[1:] != value[:-1])) + 1
            starts = np.append(0, edge)
            stops = np.append(edge, len(fp))
            # groups of two inside the batch, all at once
            inner = (stops - starts == 2) & (starts > 0) & (stops < len(fp))
            a, b = fp[starts[inner]], fp[starts[inner] + 1]
            near = (np.bitwise_count(a ^ b) <= bits) & (a != b)
            if near.any():
                out.append((np.maximum(a, b)[near].view(np.int64), np.minimum(a, b)[near].view(np.int64)))
            other = (stops - starts > 2) | (starts == 0) | (stops == len(fp))
            for s, e in zip(starts[other], stops[other], strict=True):
                key = (mask[s], value[s])
                if key != open_key:
                    close()
                    open_key, held = key, []
                held.append(fp[s:e])
            yield emit()
        close()
        yield emit()

    value = F.col("mask").bitwiseAND(F.col("fp"))
    dealt = rows.repartition("mask", value).sortWithinPartitions("mask", value, "fp")
    return dealt.mapInArrow(run, "a long, b long")


def links(fps: DataFrame, rule: SimHashRule = SimHashRule()) -> DataFrame:
    """(a, b) links that join exactly the groups connected by steps of at most ``max_bits`` bits; ``fps`` holds distinct fp values."""
    masks = [_signed(x) for x in meeting_masks(fps, rule)]
    rows = fps.select(F.explode(F.array(*[F.lit(x).cast("long") for x in masks])).alias("mask"), "fp")
    found = None
    while True:
        # places that outgrow a task are told by their counts, combined before the shuffle, and never meet in one
        rows = rows.withColumn("value", F.col("mask").bitwiseAND(F.col("fp")))
        hot = rows.groupBy("mask", "value").count().filter((F.col("count") > rule.bucket_limit) & (F.bit_count(F.bitwise_not("mask")) > rule.max_bits))
        hot = durable(hot.select("mask", "value"))
        tight = [r[0] for r in hot.select("mask").distinct().collect()]  # masks only: as many as this round dealt by
        cold = rows.join(hot, ["mask", "value"], "left_anti") if tight else rows
        met = durable(_meet(cold.select("mask", "fp"), rule))
        found = met if found is None else found.unionByName(met)
        if not tight:
            return found.distinct()
        open_ = rows.join(hot, ["mask", "value"], "left_semi").select("mask", "fp")
        finer = []
        for mask in tight:
            free = [b for b in range(BITS) if not (mask >> b) & 1]
            for k in range(rule.max_bits + 1):  # pairs agree on one of max_bits + 1 slices of the free bits
                finer.append((mask, _signed((mask | sum(1 << b for b in free[k :: rule.max_bits + 1])) & ((1 << 64) - 1))))
        deal = fps.sparkSession.createDataFrame(finer, "mask long, finer long")
        rows = open_.join(F.broadcast(deal), "mask").select(F.col("finer").alias("mask"), "fp")


#: Nodes with more neighbours than this learn the least of them from a written table of such nodes, not by a shuffle on the node.
HUB = 1_000


def _told(rows: DataFrame, by: str, least: Column) -> DataFrame:
    """Adds m, the aggregate ``least`` of the rows with the same ``by``. Rows of a hub are never brought together."""
    low = rows.groupBy(by).agg(least.alias("m"), F.count("*").alias("n"))
    hubs = durable(low.filter(F.col("n") > HUB).select(by, "m"))
    low = low.select(by, "m")
    if hubs.isEmpty():
        return rows.join(low, by)
    return rows.join(hubs.select(by), by, "left_anti").join(low, by).unionByName(rows.join(hubs, by))


def connected(edges: DataFrame) -> DataFrame:
    """(node, root) of all nodes that are not the smallest of their component, by alternating large and small stars."""
    now = durable(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct())
    mark = None
    while True:
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(now.select(F.col("b").alias("u"), F.col("a").alias("v")))
        large = _told(both, "u", F.least(F.min("v"), F.first("u"))).filter("v > u and v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
        large = durable(large)
        stars = _told(large, "a", F.min("b"))
        small = stars.filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(stars.select("a", F.col("m").alias("b")))
        now = durable(small.distinct())
        new = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if new == mark:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark = new


def duplicate_groups(docs: DataFrame, rule: SimHashRule = SimHashRule()) -> DataFrame:
    """(doc_id, fp, component_id) for each row of ``docs``: the smallest doc_id reachable over links, its own included.

    Equal fingerprints are linked whatever the texts, so texts without words form one group. Null doc_ids are
    grouped but never name a group unless all of it is null. Repeated rows get a row each.
    """
    rows = durable(fingerprints(docs, rule))
    nodes = durable(rows.groupBy("fp").agg(F.min("doc_id").alias("least")))
    groups = connected(links(nodes.select("fp"), rule))
    named = nodes.join(groups, nodes["fp"] == groups["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    names = named.groupBy("root").agg(F.min("least").alias("component_id"))
    return rows.join(named.join(names, "root").select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


def simhash_report(docs: DataFrame, rule: SimHashRule = SimHashRule()) -> DataFrame:
    """The groups with fingerprints as 16 hex digits; odd rows as in ``duplicate_groups``. An empty table gives no rows."""
    out = duplicate_groups(docs, rule)
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


@dataclass(frozen=True)
class SimilarityRule:
    """Shingles of ``words`` words; a link needs a Jaccard similarity of ``least``. A text has ``bands`` keys of ``rows`` least hashes.

    A pair at similarity 0.8 misses all keys with probability (1 - 0.8**4)**24 = 3e-6. In up to ``rounds`` rounds the texts of
    a key are compared with one of them, ``chunk`` texts a task; what is still open then is compared in blocks of
    ``block`` texts.
    """

    words: int = 5
    least: float = 0.8
    bands: int = 24
    rows: int = 4
    rounds: int = 3
    chunk: int = 256
    block: int = 8_000
    seed: int = 11


def _shingle_set(text: bytes, words: int) -> np.ndarray:
    ws = text.translate(FOLD_BYTES).split()
    if not ws:
        return np.zeros(0, np.uint64)
    parts = [ws] if len(ws) < words else list(zip(*(ws[k:] for k in range(words)), strict=False))
    return np.unique(np.fromiter((xxhash.xxh64_intdigest(b" ".join(p)) for p in parts), np.uint64, len(parts)))


@lru_cache
def _permutations(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(1, 1 << 63, n, dtype=np.uint64) | np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def _band_keys(shingles: np.ndarray, rule: SimilarityRule) -> np.ndarray:
    n = rule.bands * rule.rows
    factors, offsets = _permutations(n, rule.seed)
    least = np.full(n, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), 4096):
        x = shingles[at : at + 4096, None] * factors + offsets
        least = np.minimum(least, (x ^ (x >> np.uint64(32))).min(axis=0))
    least = least.reshape(rule.bands, rule.rows)
    out = np.arange(rule.bands, dtype=np.uint64)
    for r in range(rule.rows):
        out = (out ^ least[:, r]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out.view(np.int64)


def _text_keys(docs: DataFrame, rule: SimilarityRule) -> DataFrame:
    """(node, key) of all texts with a word; ``docs``: node, text."""

    def run(batches):
        for batch in slices(batches):
            nodes, keys = [], []
            for node, t in zip(batch.column(0).to_pylist(), text_bytes(batch.column(1)), strict=True):
                shingles = _shingle_set(t or b"", rule.words)
                if len(shingles):
                    nodes += [node] * rule.bands
                    keys.append(_band_keys(shingles, rule))
            yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(np.concatenate(keys) if keys else np.zeros(0, np.int64))], names=["node", "key"])

    return docs.mapInArrow(run, "node long, key long")


def _alike(sets: list[np.ndarray], least: float) -> list[tuple[int, int]]:
    """Links (index, earlier index) of a spanning forest of the pairs with enough similarity; every text is expanded once at most."""
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    flat = np.concatenate(sets)
    owner = np.repeat(np.arange(len(sets)), sizes)
    values, flat = np.unique(flat, return_inverse=True)
    order = np.argsort(flat, kind="stable")
    value, holders = flat[order], owner[order]
    first = np.append(0, np.cumsum(np.bincount(value, minlength=len(values))))
    starts = np.cumsum(sizes) - sizes
    new, out, left, posted = np.ones(len(sets), bool), [], len(sets), len(sets)
    for i in range(len(sets)):
        if not new[i]:
            continue
        new[i] = False
        left -= 1
        wave = [i]
        while wave and left:
            j = wave.pop()
            if left < posted / 2:  # postings of texts that are placed already only cost time
                keep = new[holders]
                value, holders, posted = value[keep], holders[keep], left
                first = np.append(0, np.cumsum(np.bincount(value, minlength=len(values))))
            own = flat[starts[j] : starts[j] + sizes[j]]
            a, n = first[own], first[own + 1] - first[own]
            at = np.repeat(a - np.cumsum(n) + n, n) + np.arange(n.sum())
            common = np.bincount(holders[at], minlength=len(sets))
            near = np.flatnonzero(new & (common >= least * (sizes + sizes[j] - common) - 1e-9))
            new[near] = False
            left -= len(near)
            out += [(int(k), j) for k in near]
            wave += near.tolist()
    return out


def _compared(texts: DataFrame, pairs: DataFrame, rule: SimilarityRule) -> DataFrame:
    """(low, node, alike): similarity of each pair (low, node). The text of ``low`` goes to as many tasks as its pairs fill, where the others stream past it."""
    sizes = pairs.groupBy("low").agg(F.ceil(F.count("*") / rule.chunk).cast("int").alias("parts"))
    dealt = pairs.join(sizes, "low").select("low", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int").alias("part"), F.col("node").alias("_node"), F.lit(1).alias("place"))
    heads = sizes.select("low", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.col("low").alias("_node"), F.lit(0).alias("place"))
    rows = dealt.unionByName(heads).join(texts, F.col("_node") == F.col("node")).select("low", "part", "place", "node", "text")

    def run(batches):
        own = np.zeros(0, np.uint64)
        for batch in slices(batches):
            out: tuple[list, list, list] = ([], [], [])
            for low, place, node, t in zip(*(batch.column(i).to_pylist() for i in (0, 2, 3)), text_bytes(batch.column(4)), strict=True):
                shingles = _shingle_set(t or b"", rule.words)
                if not place:
                    own = shingles
                    continue
                common = len(np.intersect1d(own, shingles, assume_unique=True))
                for column, x in zip(out, (low, node, common / max(1, len(own) + len(shingles) - common)), strict=True):
                    column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64())], names=["low", "node", "alike"])

    return rows.repartition("low", "part").sortWithinPartitions("low", "part", "place").mapInArrow(run, "low long, node long, alike double")


def _met(keys: DataFrame) -> DataFrame:
    """(key, node, low) of the keys that at least two nodes have; low is the smallest of them."""
    low = keys.groupBy("key").agg(F.min("node").alias("low"), F.max("node").alias("high")).filter("low < high").select("key", "low")
    return keys.join(low, "key").select("key", "node", "low")


def similar_links(texts: DataFrame, rule: SimilarityRule = SimilarityRule()) -> DataFrame:
    """(a, b) node pairs that connect all texts of at least that similarity that share a key; ``texts`` has distinct (node, text).

    The texts of a key are compared with the one of the smallest node, never with all. Distances between sets keep the
    triangle inequality: a text that is too far from that one can only be close to texts that are at least nearly
    as far, so the others are settled. Those that are not are compared again, without the first, and after ``rounds``
    rounds in blocks.
    """
    members = durable(_met(_text_keys(texts, rule)))
    # only texts that meet another one are read again
    texts = durable(texts.join(members.select(F.col("node").alias("_node")).distinct(), F.col("node") == F.col("_node"), "left_semi"))
    found = None
    for _ in range(rule.rounds):
        others = members.filter("node <> low")
        alike = durable(_compared(texts, others.select("low", "node").distinct(), rule))
        these = alike.filter(F.col("alike") >= rule.least - 1e-9).select(F.col("node").alias("a"), F.col("low").alias("b"))
        found = these if found is None else found.unionByName(these)
        told = others.join(alike, ["low", "node"])
        failed = F.when(F.col("alike") < rule.least - 1e-9, F.col("alike"))
        nearest = told.groupBy("key").agg(F.max(failed).alias("nearest")).filter("nearest is not null")
        open_ = told.join(nearest, "key").filter(F.col("alike") <= F.col("nearest") + (1 - rule.least) + 1e-9).select("key", "node")
        members = durable(_met(open_))
        if members.isEmpty():
            return found
    rest = _in_blocks(texts, members, rule)
    return rest if found is None else found.unionByName(rest)


def _in_blocks(texts: DataFrame, members: DataFrame, rule: SimilarityRule) -> DataFrame:
    """(a, b) links of the groups that keys connect: within a group of one block in one task, of more blocks each with each."""
    groups = durable(connected(members.filter("node <> low").select(F.col("node").alias("a"), F.col("low").alias("b"))))
    members = groups.unionByName(groups.select(F.col("root").alias("node"), "root").distinct())
    sizes = groups.groupBy("root").agg((F.count("*") + 1).alias("size"))
    blocks = F.ceil(F.col("size") / rule.block).cast("int")
    dealt = members.join(sizes, "root").withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    # a group of one block is one task; of more, each pair of blocks is one
    pairs = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least(F.col("block"), o).alias("x"), F.greatest(F.col("block"), o).alias("y")))
    dealt = dealt.select("node", "root", F.explode(pairs).alias("at")).select(F.col("node").alias("_node"), "root", "at.x", "at.y")

    def run(batches):
        held, nodes, open_key = [], [], None

        def close():
            found = _alike(held, rule.least) if len(held) > 1 else []
            return pa.RecordBatch.from_arrays([pa.array([nodes[i] for i, _ in found], pa.int64()), pa.array([nodes[j] for _, j in found], pa.int64())], names=["a", "b"])

        for batch in slices(batches):
            for root, x, y, node, t in zip(*(batch.column(i).to_pylist() for i in range(4)), text_bytes(batch.column(4)), strict=True):
                if (root, x, y) != open_key:
                    if len(held) > 1:
                        yield close()
                    held, nodes, open_key = [], [], (root, x, y)
                held.append(_shingle_set(t or b"", rule.words))
                nodes.append(node)
        yield close()

    rows = texts.join(dealt, F.col("node") == F.col("_node")).select("root", "x", "y", "node", "text")
    return rows.repartition("root", "x", "y").sortWithinPartitions("root", "x", "y", "node").mapInArrow(run, "a long, b long")


def one_of_each_group(docs: DataFrame, rule: SimHashRule = SimHashRule(), similarity: SimilarityRule | None = SimilarityRule()) -> DataFrame:
    """The rows of ``docs``, all columns, whose doc_id is the smallest of their group.

    Texts are linked if their fingerprints are, or (unless ``similarity`` is None) if their shingle sets are similar
    enough. Rows without a doc_id stay only where no row of the group has one, one of them. Of rows that repeat a
    doc_id and text one stays; a doc_id with several texts stays for each group that it names.
    """
    names = docs.columns
    none = -(1 << 63)
    hashed = pick(docs, "doc_id", "text").select(F.coalesce(F.col("doc_id").cast("long"), F.lit(none)).alias("id"), F.xxhash64("text").alias("h"), "text")
    fps = durable(fingerprints(hashed.select(F.col("h").alias("doc_id"), "text"), rule).distinct())  # one row a text, told by its hash
    ids = durable(hashed.select("id", "h"))
    texts = ids.groupBy("h").agg(F.min(F.when(F.col("id") != none, F.col("id"))).alias("least"))
    # nodes of the graph are text hashes; a fingerprint links its texts through the smallest of them
    nodes = fps.groupBy("fp").agg(F.min("doc_id").alias("node"))
    same = fps.join(nodes, "fp").select(F.col("doc_id").alias("a"), F.col("node").alias("b"))
    near = links(nodes.select("fp"), rule)
    left, right = nodes.select(F.col("fp").alias("a"), F.col("node").alias("na")), nodes.select(F.col("fp").alias("b"), F.col("node").alias("nb"))
    edges = same.unionByName(near.join(left, "a").join(right, "b").select(F.col("na").alias("a"), F.col("nb").alias("b")))
    if similarity:
        # each text once: by the row with the smallest id that has it
        firsts = ids.groupBy("h").agg(F.min("id").alias("id"))
        once = hashed.join(firsts.select(F.col("id").alias("_id"), F.col("h").alias("_h")), (F.col("id") == F.col("_id")) & (F.col("h") == F.col("_h"))).select(F.col("h").alias("node"), "text").dropDuplicates(["node"])
        edges = edges.unionByName(durable(similar_links(once, similarity)))
    groups = connected(edges)
    named = texts.join(groups, F.col("h") == F.col("node"), "left").select("h", "least", F.coalesce("root", "h").alias("root"))
    names_of = named.groupBy("root").agg(F.coalesce(F.min("least"), F.lit(none)).alias("id"))
    stay = named.join(names_of, "root").select("h", "id").join(ids.distinct(), ["h", "id"], "left_semi")
    # a group without any doc_id keeps its smallest text only
    stay = stay.join(named.select("h", "root"), "h").groupBy("root", "id").agg(F.min("h").alias("h")).select(F.col("id").alias("_sid"), F.col("h").alias("_sh"))
    rows = docs.select(F.struct(*names).alias("_row")).withColumn("_id", F.coalesce(F.col("_row.doc_id").cast("long"), F.lit(none))).withColumn("_h", F.xxhash64("_row.text"))
    rows = rows.join(stay, (F.col("_id") == F.col("_sid")) & (F.col("_h") == F.col("_sh")), "left_semi")
    place = F.row_number().over(Window.partitionBy("_id", "_h").orderBy("_id"))
    return rows.withColumn("_place", place).filter("_place = 1").select(*[F.col("_row").getField(n).alias(n) for n in names])
