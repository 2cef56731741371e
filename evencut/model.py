"""Splitter sets: the driver-side objects that the search returns and everything else uses."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


@dataclass(frozen=True)
class SplitterSet:
    """m distinct keys in ascending order and the sizes of their 2m+1 parts.

    Part 2i is the open range before key i (the last one follows all keys), part 2i+1 is key i alone.
    ``bound`` is the size that no open part exceeds, ``k`` the number of keys asked for, ``n`` the rows with
    a key, ``nulls`` the rows without one (part -1).
    """

    keys: tuple[Any, ...]
    counts: tuple[int, ...]
    bound: int
    k: int
    n: int
    key_type: T.DataType
    nulls: int = 0

    @property
    def m(self) -> int:
        return len(self.keys)

    @property
    def offsets(self) -> tuple[int, ...]:
        """Where each part starts if the parts are laid out in order."""
        out, at = [], 0
        for c in self.counts:
            out.append(at)
            at += c
        return tuple(out)

    @property
    def breadth(self) -> int:
        return max(self.counts[0::2], default=0)

    def lower(self, pid: int) -> Any:
        """Key at or before the part; None if it has none."""
        i = (pid - 1) // 2
        return self.keys[i] if 0 <= i < self.m else None

    def upper(self, pid: int) -> Any:
        i = pid // 2
        return self.keys[i] if i < self.m else None

    def with_counts(self, counts: Sequence[int], nulls: int | None = None) -> SplitterSet:
        counts = tuple(counts)
        return SplitterSet(self.keys, counts, max(counts[0::2], default=0), self.k, sum(counts), self.key_type, self.nulls if nulls is None else nulls)

    def splitter_rows(self, spark: SparkSession) -> DataFrame:
        """(ordinal, key, open_cnt, eq_cnt, bound), one row a splitter."""
        schema = T.StructType([T.StructField("ordinal", T.IntegerType()), T.StructField("key", self.key_type), *[T.StructField(c, T.LongType()) for c in ("open_cnt", "eq_cnt", "bound")]])
        return spark.createDataFrame([(i + 1, k, self.counts[2 * i], self.counts[2 * i + 1], self.bound) for i, k in enumerate(self.keys)], schema)

    def partition_rows(self, spark: SparkSession) -> DataFrame:
        """(pid, kind, lower, upper, cnt, offset), one row a part."""
        schema = T.StructType([T.StructField("pid", T.IntegerType()), T.StructField("kind", T.StringType()), T.StructField("lower", self.key_type), T.StructField("upper", self.key_type), T.StructField("cnt", T.LongType()), T.StructField("offset", T.LongType())])
        return spark.createDataFrame([(p, "eq" if p % 2 else "open", self.lower(p), self.upper(p), c, o) for p, (c, o) in enumerate(zip(self.counts, self.offsets, strict=True))], schema)


@dataclass(frozen=True)
class PairSplitters:
    """Common splitters of two key columns, with both tables' part sizes and each part's cost."""

    keys: tuple[Any, ...]
    left: tuple[int, ...]
    right: tuple[int, ...]
    costs: tuple[int, ...]
    bound: int
    k: int
    cost_name: str
    key_type: T.DataType
    probes: int = field(default=0, compare=False)

    @property
    def m(self) -> int:
        return len(self.keys)

    def side(self, which: str) -> SplitterSet:
        counts = self.left if which == "left" else self.right
        return SplitterSet(self.keys, counts, max(counts[0::2], default=0), self.k, sum(counts), self.key_type)

    def partition_rows(self, spark: SparkSession) -> DataFrame:
        """(pid, kind, lower, upper, n1, n2, cost): balanced units of join work."""
        one = self.side("left")
        schema = T.StructType([T.StructField("pid", T.IntegerType()), T.StructField("kind", T.StringType()), T.StructField("lower", self.key_type), T.StructField("upper", self.key_type), *[T.StructField(c, T.LongType()) for c in ("n1", "n2", "cost")]])
        rows = [(p, "eq" if p % 2 else "open", one.lower(p), one.upper(p), a, b, c) for p, (a, b, c) in enumerate(zip(self.left, self.right, self.costs, strict=True))]
        return spark.createDataFrame(rows, schema)
