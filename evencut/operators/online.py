"""Splitters and heavy keys from a sample of the rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from . import search
from .assign import partition_id
from .cdf import key_frequencies

#: Hash space of numbered rows: P is prime; with the number reduced first, no product leaves 61 bits. Integers only, so that SQL can say the same.
P, MULTIPLIER = 2_147_483_647, 506_952_114
#: Hash space of rows without numbers.
SPACE = 1 << 62


def integer_hash(row_id: Column) -> Column:
    return F.pmod(F.pmod(row_id.cast("long"), F.lit(P)) * F.lit(MULTIPLIER), F.lit(P))


def wanted(k: int, sample_rows: str | int, n: int) -> int:
    """Rows to draw: 10 * k ('10k'), the square root of N ('sqrt'), or a number."""
    return 10 * k if sample_rows == "10k" else int(n**0.5) if sample_rows == "sqrt" else int(sample_rows)


def sample_expected(df: DataFrame, want: int, n: int, row_id: Column | None = None, seed: int = 0) -> DataFrame:
    """Each row with the same chance want / n, whatever its content, so ``want`` rows are expected, and a heavy key has its share of them.

    Rows are told by ``row_id``, or else by their place in the scan.
    """
    if row_id is not None:
        return df.filter(integer_hash(row_id) < min(P, -(-want * P // max(1, n))))
    return df.filter(F.pmod(F.xxhash64(F.monotonically_increasing_id(), F.lit(seed)), F.lit(SPACE)) < min(SPACE, -(-want * SPACE // max(1, n))))


def sample(df: DataFrame, k: int, sample_rows: str | int = "10k", row_id: Column | None = None, n: int | None = None) -> DataFrame:
    """About ``wanted`` rows, drawn row by row."""
    n = df.count() if n is None else n
    return sample_expected(df, wanted(k, sample_rows, n), n, row_id)


def sampled_splitters(df: DataFrame, key: str | Column, k: int, sample_rows: str | int = "10k", row_id: Column | None = None, recount: bool = False) -> SplitterSet:
    """The optimum of a sample. Counts are the sample's, or exact ones of all rows if ``recount``."""
    key = F.col(key) if isinstance(key, str) else key
    found = search.optimal_splitters(sample(df, k, sample_rows, row_id), key, k)
    if not recount:
        return found
    sizes = {r["pid"]: r["n"] for r in df.groupBy(partition_id(key, found).alias("pid")).agg(F.count("*").alias("n")).collect()}
    return found.with_counts([sizes.get(p, 0) for p in range(2 * found.m + 1)], sizes.get(-1, 0))


def heavy_keys(df: DataFrame, key: str | Column, share: float, k: int, sample_rows: str | int = "10k", row_id: Column | None = None, verify: bool = True) -> DataFrame:
    """(key, cnt) of keys with at least ``share`` of the sampled rows; with ``verify``, counted in all rows and checked there."""
    rows = sample(df, k, sample_rows, row_id)
    counts = key_frequencies(rows, key)
    total = F.lit(rows.count())
    likely = counts.filter(F.col("cnt") >= share * total)  # at most 1 / share keys
    if not verify:
        return likely
    everything = key_frequencies(df, key)
    return everything.join(F.broadcast(likely.select("key")), "key", "left_semi").filter(F.col("cnt") >= share * df.count())


def evaluate(df: DataFrame, key: str | Column, k: int, sample_rows: str | int = "10k", row_id: Column | None = None) -> float:
    """Breadth of the sampled set on all rows over the optimum."""
    best = search.optimal_splitters(df, key, k).bound
    return sampled_splitters(df, key, k, sample_rows, row_id, recount=True).breadth / max(1, best)
