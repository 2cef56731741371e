"""Input distributions as integer expressions that Spark and DuckDB evaluate alike.

``i`` is a row number column. Text differs between the two only in the name of whole division.
"""

from __future__ import annotations

#: Prime size of the hash space and the odd multiplier.
P, MULTIPLIER = 99_991, 2_654_435_761
#: Integer division: Spark says div, DuckDB says //.
SPARK, DUCKDB = "div", "//"


def hashed(i: str, p: int = P) -> str:
    return f"((cast({i} as bigint) * {MULTIPLIER}) % {p})"


def uniform(i: str, d: int) -> str:
    return f"({hashed(i)} % {d})"


def sequential(i: str, d: int) -> str:
    """Segments 0..d-1, again and again, in row order."""
    return f"(cast({i} as bigint) % {d})"


def heavy_hitter(i: str, other: str, heavy: int = 0) -> str:
    """One value takes every second row."""
    return f"(case when cast({i} as bigint) % 2 = 0 then cast({heavy} as bigint) else cast({other} as bigint) end)"


def zipf(i: str, d: int, div: str) -> str:
    """Exponent one half: the inverse of the distribution is a square."""
    h = hashed(i)
    return f"((cast({d} as bigint) * {h} * {h}) {div} (cast({P} as bigint) * {P}))"


def self_similar(i: str, bits: int, div: str) -> str:
    """80-20: each bit is one for 2 of 10 digits, the highest bit from the third digit on."""
    h = f"((cast({i} as bigint) * {MULTIPLIER}) % 1000000000000)"
    parts = [f"(case when ({h} {div} {10 ** (b + 2)}) % 10 >= 8 then cast({1 << (bits - 1 - b)} as bigint) else cast(0 as bigint) end)" for b in range(bits)]
    return "(" + " + ".join(parts) + ")"


def moving_cluster(i: str, d: int, rows: int, window: int, div: str) -> str:
    """A window of keys that moves with the row number; uniform if the window is no smaller than the domain."""
    if d < window:
        return uniform(i, d)
    return f"(((cast({d - window} as bigint) * cast({i} as bigint)) {div} {rows}) + ({hashed(i)} % {window + 1}))"
