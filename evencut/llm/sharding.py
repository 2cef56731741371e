"""Jump consistent hashing of stable keys to shards, as plain column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import pick, unpacked

#: Fixed value: the multiplier of the published generator, in four 16-bit limbs, lowest first.
LIMBS = (0xB0FD, 0x87B0, 0x2EE6, 0x27BB)
LOW32 = 0xFFFFFFFF
#: Numbering cells over all shards; the table of their sizes is broadcast and never larger.
CELLS = 32_768


def _advance(high: Column, low: Column) -> tuple[Column, Column]:
    """One step of the 64-bit generator on 32-bit halves; no product leaves 63 bits, so ANSI mode holds."""
    c0, c1, c2, c3 = (F.lit(c).cast("long") for c in LIMBS)
    low16 = lambda x: F.shiftleft(x.bitwiseAND(F.lit(0xFFFF).cast("long")), 16)
    below = low * c0 + low16(low * c1) + F.lit(1).cast("long")
    above = F.shiftrightunsigned(below, 32) + F.shiftrightunsigned(low * c1, 16) + low * c2 + low16(low * c3) + high * c0 + low16(high * c1)
    mask = F.lit(LOW32).cast("long")
    return above.bitwiseAND(mask), below.bitwiseAND(mask)


def jump_shard(key: Column, shards: int) -> Column:
    """Shard 0 to shards-1 of a 64-bit key. With one more shard, a key stays or moves to the new shard."""
    key = key.cast("long")
    mask = F.lit(LOW32).cast("long")
    start = F.struct(
        F.shiftrightunsigned(key, 32).bitwiseAND(mask).alias("high"),
        key.bitwiseAND(mask).alias("low"),
        F.lit(-1).cast("long").alias("last"),
        F.lit(0).cast("long").alias("next"),
    )

    def step(state: Column, _: Column) -> Column:
        high, low = _advance(state["high"], state["low"])
        jump = (state["next"] + 1).cast("double") * (F.lit(float(1 << 31)) / (F.shiftrightunsigned(high, 1) + 1).cast("double"))
        moved = F.struct(high.alias("high"), low.alias("low"), state["next"].alias("last"), jump.cast("long").alias("next"))
        return F.when(state["next"] < shards, moved).otherwise(state)

    # each step moves on by one shard at least, so `shards` steps always suffice
    return F.aggregate(F.sequence(F.lit(1), F.lit(shards)), start, step, lambda s: s["last"].cast("int"))


def stable_key(column: Column, kind: str) -> Column:
    """64-bit key of a column: integers as they are, anything else hashed; null counts as key 0."""
    whole = kind in ("tinyint", "smallint", "int", "bigint")
    return F.coalesce(column.cast("long") if whole else F.xxhash64(column), F.lit(0).cast("long"))


def assign_shards(docs: DataFrame, shards: int = 8, key: str = "doc_id", grow_by: int = 1) -> DataFrame:
    """All columns of ``docs`` plus shard and grown_shard (with ``grow_by`` more shards), which replace columns of these names.

    Rows with the same key share a shard, a null key counts as 0, and only the key and the number of shards
    decide, so reruns and other tables agree.
    """
    k = stable_key(docs[key], dict(docs.dtypes)[key])
    names = [c for c in docs.columns if c not in ("shard", "grown_shard")]
    return docs.select(*[docs[c] for c in names], jump_shard(k, shards).alias("shard"), jump_shard(k, shards + grow_by).alias("grown_shard"))


def numbered(rows: DataFrame, shards: int, order: list[str]) -> DataFrame:
    """Adds slot: 0, 1, ... without gaps in each shard, by cells of the hashed ``order`` columns, then by those columns.

    Each shard is dealt over many cells; cell sizes are counted first (a table of at most ``CELLS`` rows), then
    rows are numbered inside their cell, so no task ever holds a shard. ``rows`` has no columns but those of
    ``shard_report`` or a packed row, so the working names meet none of a caller's.
    """
    cells = max(1, CELLS // shards)
    digest = F.md5(F.concat_ws(":", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in order]))
    rows = rows.withColumn("_cell", F.pmod(F.conv(F.substring(digest, 1, 6), 16, 10).cast("long"), F.lit(cells)).cast("int"))
    counts = rows.groupBy("shard", "_cell").count()
    before = Window.partitionBy("shard").orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", "_cell", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_before"))
    place = F.row_number().over(Window.partitionBy("shard", "_cell").orderBy(*order))
    out = rows.withColumn("_place", place).join(F.broadcast(starts), ["shard", "_cell"])
    return out.withColumn("slot", (F.col("_before") + F.col("_place") - 1).cast("long")).drop("_cell", "_place", "_before")


def _measured(rows: DataFrame, doc_id: Column, text: Column, *more: str) -> DataFrame:
    return rows.select(
        doc_id.cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long").alias("size"),
        F.coalesce(F.crc32(text.cast("binary")), F.lit(0)).cast("long").alias("text_crc32"),
        *more,
    )


def in_shards(docs: DataFrame, shards: int = 8) -> DataFrame:
    """All columns of ``docs`` (doc_id, text) plus shard and slot, which replace columns of these names.

    A null doc_id counts as key 0, a null text as empty; repeated rows get slots of their own.
    """
    names = [c for c in docs.columns if c not in ("shard", "slot")]
    rows = _measured(docs.select(F.struct(*names).alias("_row")), F.col("_row.doc_id"), F.col("_row.text"), "_row")
    return unpacked(numbered(assign_shards(rows, shards), shards, ["doc_id", "size", "text_crc32"]), names, F.col("shard"), F.col("slot"))


def shard_report(docs: DataFrame, shards: int = 8) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): size, checksum, shard, slot in the shard and shard after growth.

    Null texts have size 1 and checksum 0. Rows that repeat a doc_id share its shard and get slots of their own. An
    empty table gives no rows; other columns are ignored.
    """
    skinny = _measured(pick(docs, "doc_id", "text"), F.col("doc_id"), F.col("text"))
    out = numbered(assign_shards(skinny, shards), shards, ["doc_id", "size", "text_crc32"])
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def write_shards(docs: DataFrame, path: str, shards: int = 8, key: str = "doc_id") -> None:
    """Writes ``docs`` as Parquet below ``path``, a folder ``shard=i`` for each shard that has rows; a column named shard is replaced, null keys count as 0."""
    rows = assign_shards(docs, shards, key)
    rows.select(*[c for c in docs.columns if c != "shard"], "shard").write.partitionBy("shard").parquet(path)
