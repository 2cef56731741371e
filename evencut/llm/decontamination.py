"""Benchmark decontamination by a hash set of normalised n-grams.

The benchmark's n-grams are hashed into a bitmap of bounded size that travels with the plan. Every window of 13
words holds exactly one whole block of 7 words that starts at a multiple of 7, so only those blocks of a document
are hashed and looked up. Where a block's bit is set, the block leaves the row with the words around it, meets the
table of the benchmark's blocks by its whole hash, and its windows are then verified word for word against the window
table. Nothing but those few blocks is shuffled. There is one way for every size of benchmark: the more of the bitmap
is set, the more blocks leave their rows (19 words for every 7 at most), and Spark chooses how to join from the sizes of
the written tables.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import alnum_word_count, alnum_words, durable, pick, unpacked

#: The bitmap has 256 bits for each block, rounded up to a power of two, but at most 64 * 2**MAX_POWER bits (1 MiB).
MAX_POWER = 17


def _gram(words: Column, start: Column, length: Column | int) -> Column:
    return F.array_join(F.slice(words, start, length), " ")


def benchmark_windows(benchmark: DataFrame, width: int = 13) -> DataFrame:
    """(window, n, item_id): each distinct window with each item that has it. Short items are one window; items without words have none."""
    words = benchmark.select(F.col("item_id").cast("string").alias("item_id"), alnum_words(benchmark["text"]).alias("words")).filter("size(words) > 0")
    n = F.least(F.size("words"), F.lit(width))
    starts = F.sequence(F.lit(1), F.size("words") - n + 1)
    grams = F.transform(starts, lambda i: F.array_join(F.slice("words", i, n), " "))
    return words.select("item_id", n.alias("n"), F.explode(grams).alias("window")).distinct()


def _block(width: int) -> int:
    """Words of a block; each window of ``width`` words holds one whole block of every ``width - block + 1`` that start in a row."""
    return (width + 1) // 2


def benchmark_blocks(windows: DataFrame) -> DataFrame:
    """(n, h): hashes of all blocks of the windows, by the windows' length."""
    size = F.floor((F.col("n") + 1) / 2).cast("int")
    hashes = F.transform(F.sequence(F.lit(1), F.col("n") - size + 1), lambda i: F.xxhash64(F.slice("words", i, size)))
    return windows.select("n", F.split("window", " ").alias("words")).select("n", F.explode(hashes).alias("h")).distinct()


def _bitmap(blocks: DataFrame, n_blocks: int) -> list[int]:
    """Bitmap of the hashes of all blocks, as longs; bounded by ``MAX_POWER`` whatever the benchmark. The driver gets a row for each long."""
    power = min(MAX_POWER, max(4, (4 * n_blocks - 1).bit_length()))
    cells = blocks.select(F.pmod(F.shiftright("h", 6), F.lit(1 << power)).cast("int").alias("cell"), F.pmod("h", F.lit(64)).cast("int").alias("bit")).distinct()
    out = [0] * (1 << power)
    for cell, bits in cells.groupBy("cell").agg(F.collect_list("bit")).toLocalIterator():
        for bit in bits:
            out[cell] |= 1 << bit
    return [x - (1 << 64) if x >> 63 else x for x in out]


def candidate_blocks(docs: DataFrame, lengths: list[int], bitmap: list[int]) -> DataFrame:
    """(doc columns, n, h, first, around) of blocks that pass the bitmap, with the words of all windows that hold them from word ``first`` on; ``docs`` has a ``words`` column."""
    carried = [c for c in docs.columns if c != "words"]
    # a foldable cast of one string: a long array literal without a call into the JVM for each element
    table = F.split(F.lit(",".join(map(str, bitmap))), ",").cast("array<bigint>")
    none = F.array().cast("array<int>")

    def passes(i: Column, block: int) -> Column:
        h = F.xxhash64(F.slice("words", i, block))
        word = F.get(table, F.pmod(F.shiftright(h, 6), F.lit(len(bitmap))).cast("int"))
        return F.getbit(word, F.pmod(h, F.lit(64)).cast("int")) == 1

    def of_length(n: int) -> Column:
        block = _block(n)
        step = n - block + 1
        last = F.size("words") - (n - 1)
        blocks = F.when(last >= 1, F.sequence(F.lit(1), F.size("words") - (block - 1), F.lit(step))).otherwise(none)

        def leave(i: Column) -> Column:
            first = F.greatest(F.lit(1), i - (step - 1))
            around = F.slice("words", first, F.least(i, last) - first + n)
            return F.struct(F.lit(n).alias("n"), F.xxhash64(F.slice("words", i, block)).alias("h"), first.alias("first"), around.alias("around"))

        return F.transform(F.filter(blocks, lambda i: passes(i, block)), leave)

    return docs.select(*carried, F.explode(F.concat(*[of_length(n) for n in lengths])).alias("_b")).select(*carried, "_b.*")


def verified_windows(docs: DataFrame, benchmark: DataFrame, width: int = 13) -> DataFrame:
    """(doc_id, _text_hash, n_words, start, stop, items): word spans, counted from 1 and end exclusive, that are windows of the benchmark.

    A document is told by its doc_id and the hash of its text, so rows that repeat a doc_id with another text are
    judged each on its own. Null and empty texts, and benchmark items without words, match nothing.
    """
    windows = durable(benchmark_windows(benchmark, width))
    blocks = durable(benchmark_blocks(windows))
    lengths = sorted(r[0] for r in windows.select("n").distinct().collect())  # at most `width` numbers
    base = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("_text_hash"), alnum_words(F.col("text")).alias("words"))
    base = base.withColumn("n_words", F.size("words").cast("long"))
    if not lengths:
        return base.select("doc_id", "_text_hash", "n_words", F.lit(0).alias("start"), F.lit(0).alias("stop"), F.array().cast("array<string>").alias("items")).filter("false")
    met = candidate_blocks(base, lengths, _bitmap(blocks, blocks.count())).join(blocks, ["n", "h"], "left_semi")
    offsets = F.sequence(F.lit(0), F.size("around") - F.col("n"))
    found = F.explode(F.transform(offsets, lambda o: F.struct((F.col("first") + o).alias("start"), _gram(F.col("around"), o + 1, F.col("n")).alias("window"))))
    candidates = met.select("doc_id", "_text_hash", "n_words", "n", found.alias("_w")).select("doc_id", "_text_hash", "n_words", "n", "_w.*")
    known = durable(windows.groupBy("window").agg(F.collect_set("item_id").alias("items")))
    return candidates.join(known, "window").select("doc_id", "_text_hash", "n_words", "start", (F.col("start") + F.col("n")).alias("stop"), "items")


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 13) -> DataFrame:
    """(doc_id, _text_hash, n_words, n_hit, item_ids) for each distinct document with a hit. Odd rows as in ``verified_windows``."""
    spans = verified_windows(docs, benchmark, width).groupBy("doc_id", "_text_hash").agg(
        F.first("n_words").alias("n_words"),
        F.array_sort(F.collect_set(F.struct("start", "stop"))).alias("spans"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("item_ids"),
    )
    # words in the union of the spans: each adds what lies beyond the furthest end so far
    start = F.struct(F.lit(0).cast("long").alias("total"), F.lit(0).alias("reached"))
    union = F.aggregate(
        "spans",
        start,
        lambda a, s: F.struct((a["total"] + F.greatest(F.lit(0), s["stop"] - F.greatest(s["start"], a["reached"]))).alias("total"), F.greatest(a["reached"], s["stop"]).alias("reached")),
        lambda a: a["total"],
    )
    return spans.select("doc_id", "_text_hash", "n_words", union.alias("n_hit"), "item_ids")


def _with(rows: DataFrame, found: DataFrame, how: str = "left") -> DataFrame:
    """Rows joined to what was found of their document; a null doc_id meets a null doc_id."""
    same = rows["doc_id"].eqNullSafe(found["doc_id"]) & (rows["_text_hash"] == found["_text_hash"])
    out = rows.join(found, same, how)
    return out if how == "left_anti" else out.drop(found["doc_id"]).drop(found["_text_hash"])


def contamination_report(docs: DataFrame, benchmark: DataFrame, width: int = 13, percent: int = 5) -> DataFrame:
    """One row for each row of ``docs``: words, hit words, items with occurring windows, and whether hits reach ``percent``.

    Null and empty texts have no words and are clean; an empty table gives no rows; other columns are ignored.
    """
    rows = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("_text_hash"), alnum_word_count(F.col("text")).alias("n_words"))
    out = _with(rows, contamination(docs, benchmark, width).drop("n_words"))
    n_hit = F.coalesce("n_hit", F.lit(0).cast("long"))
    ids = F.coalesce("item_ids", F.array().cast("array<string>"))
    return out.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size(ids).cast("long").alias("n_items"),
        F.sha2(F.array_join(ids, ",").cast("binary"), 256).alias("items_sha256"),
        ((n_hit > 0) & (n_hit * 100 >= F.col("n_words") * percent)).alias("contaminated"),
    )


def decontaminated(docs: DataFrame, benchmark: DataFrame, width: int = 13, percent: int = 5) -> DataFrame:
    """The rows of ``docs``, all columns, that are not contaminated. Rows without text stay; repeated rows stay or go together.

    The table of contaminated documents is written first, so that Spark knows its size when it chooses the join.
    """
    bad = contamination(docs, benchmark, width).filter((F.col("n_hit") > 0) & (F.col("n_hit") * 100 >= F.col("n_words") * percent))
    bad = durable(bad.select("doc_id", "_text_hash"))
    rows = docs.select(F.struct(*docs.columns).alias("_row")).withColumn("doc_id", F.col("_row.doc_id").cast("long")).withColumn("_text_hash", F.xxhash64("_row.text"))
    return unpacked(_with(rows, bad, "left_anti"), docs.columns)


def without_spans(docs: DataFrame, benchmark: DataFrame, width: int = 13) -> DataFrame:
    """(doc_id, text) for each row of ``docs``, hit words taken out; the other words are joined by single blanks, folded.

    A null text has no words, so its text is empty.
    """
    base = pick(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("_text_hash"), alnum_words(F.col("text")).alias("words"))
    places = verified_windows(docs, benchmark, width).select("doc_id", "_text_hash", "start", "stop").distinct()
    earlier = Window.partitionBy("doc_id", "_text_hash").orderBy("start", "stop").rowsBetween(Window.unboundedPreceding, -1)
    places = places.withColumn("reached", F.coalesce(F.max("stop").over(earlier), F.lit(1)))
    gap = F.when(F.col("start") > F.col("reached"), F.struct("reached", (F.col("start") - F.col("reached")).alias("size")))
    gaps = places.groupBy("doc_id", "_text_hash").agg(F.array_sort(F.collect_list(gap)).alias("gaps"), F.max("stop").alias("last"))
    out = _with(base, gaps)
    kept = F.concat(F.flatten(F.transform("gaps", lambda g: F.slice("words", g["reached"], g["size"]))), F.slice("words", F.col("last"), F.greatest(F.size("words") - F.col("last") + 1, F.lit(0))))
    return out.select("doc_id", F.array_join(F.coalesce(F.when(F.col("last").isNotNull(), kept), F.col("words")), " ").alias("text"))
