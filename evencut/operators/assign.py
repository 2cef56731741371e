"""Which part a key belongs to: 2i for the open range before splitter i, 2i+1 for splitter i, -1 for no key."""

from __future__ import annotations

from collections.abc import Sequence
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import SplitterSet

try:  # Spark 4 searches sorted arrays inside generated code
    from pyspark.sql.internal import InternalFunction

    _binary_search = InternalFunction.array_binary_search
except (ImportError, AttributeError):
    _binary_search = None

#: Up to so many splitters a nested CASE stays inside the code generator's limits.
MAX_CASE = 31
#: Number splitters beyond this number become one folded string instead of a literal each, which is also searched faster.
MANY = 16


def literal(value: Any, kind: T.DataType) -> Column:
    if isinstance(kind, T.StructType):
        return F.struct(*[literal(v, f.dataType).alias(f.name) for v, f in zip(value, kind.fields, strict=True)])
    return F.lit(value).cast(kind)


def key_array(keys: Sequence[Any], kind: T.DataType) -> Column:
    """The splitters as one foldable array of the key's own type."""
    if not keys:
        return F.array().cast(T.ArrayType(kind))
    if len(keys) > MANY and isinstance(kind, T.LongType | T.IntegerType | T.ShortType | T.DoubleType):
        return F.split(F.lit(",".join(map(str, keys))), ",").cast(T.ArrayType(kind))
    return F.array(*[literal(k, kind) for k in keys])


def padded(keys: Sequence[Any]) -> tuple[list[Any], int]:
    """Keys filled up with repeats of the last one to 2**depth - 1 entries, and the depth."""
    depth = max(1, len(keys).bit_length())
    return [*keys, *[keys[-1]] * ((1 << depth) - 1 - len(keys))] if keys else [], depth


def _quick(kind: T.DataType) -> bool:
    """Keys of fixed width are searched in generated code; for others the search carries a comparator, which no two plans share."""
    return _binary_search is not None and isinstance(kind, T.NumericType | T.DatetimeType) and not isinstance(kind, T.DecimalType)


def _plain(col: Column, kind: T.DataType) -> Column:
    """Both zeros of floating-point keys are one key."""
    return col + F.lit(0.0).cast(kind) if isinstance(kind, T.DoubleType | T.FloatType) else col


def _halving(col: Column, keys: Sequence[Any], kind: T.DataType) -> Column:
    """Number of splitters at or below a key, by a halving search of fixed depth in higher-order functions."""
    array = key_array(keys, kind)
    steps = F.array(*[F.lit(1 << b) for b in range(len(keys).bit_length() - 1, -1, -1)])
    # beyond the end `get` gives NULL, and the comparison then keeps the position
    return F.aggregate(steps, F.lit(0), lambda at, step: F.when(F.get(array, at + step - 1) <= col, at + step).otherwise(at))


def position(col: Column, keys: Sequence[Any], kind: T.DataType) -> Column:
    """Number of splitters at or below a key."""
    if not keys:
        return F.lit(0)
    if not _quick(kind):
        return _halving(col, keys, kind)
    # a place of 0 or more is a hit, else it is -1 - (splitters below the key): either way told without a second search
    return F.abs(_binary_search(key_array(keys, kind), _plain(col, kind)) + 1)


def _case(col: Column, keys: Sequence[Any], kind: T.DataType, low: int, high: int) -> Column:
    if low == high:
        return F.lit(2 * low)
    mid = (low + high) // 2
    key = literal(keys[mid], kind)
    return F.when(col < key, _case(col, keys, kind, low, mid)).when(col == key, F.lit(2 * mid + 1)).otherwise(_case(col, keys, kind, mid + 1, high))


def _linear(col: Column, keys: Sequence[Any], kind: T.DataType) -> Column:
    array = key_array(keys, kind)
    below = F.size(F.filter(array, lambda x: x <= col))
    return 2 * below - F.exists(array, lambda x: x == col).cast("int")


def _arrow(col: Column, keys: Sequence[Any]) -> Column:
    sorted_keys = np.array(keys)

    @F.pandas_udf("int")
    def find(x: pd.Series) -> pd.Series:
        values = x.fillna(0).to_numpy()
        at = np.searchsorted(sorted_keys, values, side="right")
        hit = (at > 0) & (sorted_keys[np.maximum(at - 1, 0)] == values) if len(sorted_keys) else np.zeros(len(values), bool)
        return pd.Series((2 * at - hit).astype("int32")).where(x.notna().to_numpy(), -1)

    return find(col)


def partition_id(col: Column, splitters: SplitterSet | tuple[Sequence[Any], T.DataType], method: str = "search") -> Column:
    """Part number of a key column. ``method``: search (generated code for keys of fixed width), hof (higher-order functions, any type), case (few splitters), arrow (numbers) or linear (tests)."""
    keys, kind = (splitters.keys, splitters.key_type) if isinstance(splitters, SplitterSet) else splitters
    if method == "arrow":
        return _arrow(col, keys)
    if method == "case":
        if len(keys) > MAX_CASE:
            raise ValueError(f"case takes at most {MAX_CASE} splitters")
        found = _case(col, keys, kind, 0, len(keys))
    elif method == "linear":
        found = _linear(col, keys, kind)
    elif not keys:
        found = F.lit(0)
    elif method == "hof" or not _quick(kind):
        # one search gives the place and, by comparing the key found there, the equality
        array = key_array(keys, kind)
        found = F.aggregate(F.array(_halving(col, keys, kind)), F.lit(0), lambda _, at: 2 * at - F.when(F.get(array, at - 1) == col, 1).otherwise(0))
    else:
        # a place of 0 or more is a hit, 2 * at + 1; else it is -1 - below, and the part 2 * below: both are half of |4 * at + 3|, so the search stands in the expression once
        found = F.shiftright(F.abs(4 * _binary_search(key_array(keys, kind), _plain(col, kind)) + 3), 1)
    return F.when(col.isNull(), F.lit(-1)).otherwise(found).cast("int")
