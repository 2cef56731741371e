"""Helpers shared by the corpus operators: column selection, Arrow text access, checkpoint folders, sizes."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the contracts: ASCII blanks part words; ASCII upper case is folded by table.
BLANK_WORD = r"[^\x20\x09-\x0D]+"
#: ASCII letters and digits and all of non-ASCII: the contract's class, as two tests that Java's engine answers by table.
ALNUM_WORD = r"[\p{Alnum}[^\p{ASCII}]]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: The same fold for UTF-8 bytes, where bytes below 128 stand for ASCII alone.
FOLD_BYTES = bytes.maketrans(UPPER.encode(), LOWER.encode())


def pick(docs: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, so that other columns of the input cannot clash with working ones."""
    return docs.select(*[docs[n] for n in names])


def ascii_lower(text: Column) -> Column:
    """Folds A-Z and no other letters; a text of ASCII alone takes the quick way."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def alnum_words(text: Column) -> Column:
    """Folded words of a text; a null text has none."""
    return F.coalesce(F.regexp_extract_all(ascii_lower(text), F.lit(ALNUM_WORD), F.lit(0)), F.array().cast("array<string>"))


def alnum_word_count(text: Column) -> Column:
    """Number of folded words; folding moves no word boundary, so the text is counted as it is."""
    return F.coalesce(F.regexp_count(text, F.lit(ALNUM_WORD)), F.lit(0)).cast("long")


def blank_word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(BLANK_WORD)), F.lit(0)).cast("long")


def text_bytes(column: pa.Array | pa.ChunkedArray) -> list[bytes | None]:
    return column.cast(pa.large_binary()).to_pylist()


def slices(batches: Iterator[pa.RecordBatch], rows: int = 1000, most: int = 8_000_000) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, without copying, so that few texts at a time become Python objects.

    A slice has at most ``rows`` rows and, unless one row alone has more, about ``most`` bytes in its string columns.
    """
    for batch in batches:
        sizes = np.zeros(batch.num_rows, np.int64)
        for column in batch.columns:
            if pa.types.is_string(column.type) or pa.types.is_large_string(column.type):
                sizes += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
        upto, at = np.cumsum(sizes), 0
        while at < batch.num_rows:
            done = int(upto[at - 1]) if at else 0
            stop = min(at + rows, max(at + 1, int(np.searchsorted(upto, done + most, side="right"))))
            yield batch.slice(at, stop - at)
            at = stop


def byte_totals(texts: list[bytes], classes: np.ndarray) -> np.ndarray:
    """For each text and each of the (256-entry) class tables, how many bytes belong to the class."""
    sizes = np.fromiter((len(t) for t in texts), np.int64, len(texts))
    out = np.zeros((len(texts), len(classes)), np.int64)
    full = np.flatnonzero(sizes)
    if len(full):
        data = np.frombuffer(b"".join(texts), np.uint8)
        starts = (np.cumsum(sizes) - sizes)[full]
        for j, table in enumerate(classes):
            out[full, j] = np.add.reduceat(table[data], starts, dtype=np.int64)
    return out


def byte_class(chars: bytes) -> np.ndarray:
    table = np.zeros(256, np.uint8)
    table[list(chars)] = 1
    return table


IS_BLANK = byte_class(b"\x20\x09\x0a\x0b\x0c\x0d")
#: A code point starts at every byte that is no UTF-8 continuation byte.
IS_START = np.array([(b & 0xC0) != 0x80 for b in range(256)], np.uint8)


def shared_dir(spark: SparkSession) -> str:
    """The shared checkpoint folder of the session. Where none is configured, a local session gets one of its own; on a
    cluster that is an error, since a folder of one machine would not be seen by the others."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        base = spark.conf.get("spark.checkpoint.dir", None)
        if not base and not re.match(r"local(\[|$)", context.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        context.setCheckpointDir(base or tempfile.mkdtemp(prefix="evencut-checkpoint-"))
    return context._jsc.sc().getCheckpointDir().get()


#: Runtime setting of Spark 4.1: shuffle files of an execution go when it ends.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Tables written inside the open ``scratch`` blocks, innermost last.
_OPEN: list[list[str]] = []


def durable(df: DataFrame) -> DataFrame:
    """Cuts the lineage through a Parquet table in the shared folder, which survives the loss of executors.

    The shuffle files behind the table are of no use once it is written, so they are removed with it. The table itself
    goes with the ``scratch`` block around, if there is one.
    """
    spark = df.sparkSession
    path = os.path.join(shared_dir(spark), f"table-{uuid.uuid4().hex}")
    if _OPEN:
        _OPEN[-1].append(path)
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(_CLEANUP) if before is None else spark.conf.set(_CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder, in whatever store it is."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Deletes the ``durable`` tables of the block at its end: for callers that write their result inside it."""
    _OPEN.append([])
    try:
        yield
    finally:
        for path in _OPEN.pop():
            remove(spark, path)


def packed(docs: DataFrame, *names: str) -> DataFrame:
    """The whole row as one struct, ``_row``, next to the named columns: no working column can meet one of the caller's."""
    return docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("_row"), *[docs[n].alias(n) for n in names])


def unpacked(rows: DataFrame, names: list[str], *more: Column) -> DataFrame:
    """The caller's columns again, in their order, and ``more``."""
    return rows.select(*[F.col("_row").getField(n).alias(n) for n in names], *more)
