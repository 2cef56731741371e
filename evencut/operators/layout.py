"""Physical placement by splitters: one shuffle, no sampling and no counting, since the counts are known."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SplitterSet
from .assign import partition_id


@dataclass(frozen=True)
class Slots:
    """For each part: its first slot and over how many slots it is spread. Slots follow the order of the parts; the last is for rows without a key."""

    first: tuple[int, ...]
    spread: tuple[int, ...]
    total: int

    def column(self, pid: Column, row: Column) -> Column:
        first, spread = _literal(self.first), _literal(self.spread)
        wide = F.get(spread, pid)
        inside = F.when(wide > 1, F.pmod(F.xxhash64(row), wide.cast("long")).cast("int")).otherwise(0) if max(self.spread, default=1) > 1 else F.lit(0)
        return F.when(pid < 0, F.lit(self.total - 1)).otherwise(F.get(first, pid) + inside).cast("int")


def slots(splitters: SplitterSet, target_rows: int) -> Slots:
    """Packs small neighbouring parts together and spreads single-key parts beyond the target over several slots.

    Open parts are never spread: their bound is what the search made small.
    """
    first, spread, slot, held = [], [], 0, 0
    for pid, count in enumerate(splitters.counts):
        wide = max(1, -(-count // target_rows)) if pid % 2 else 1
        if held and (held + count > target_rows or wide > 1):
            slot, held = slot + 1, 0
        first.append(slot)
        spread.append(wide)
        if wide > 1:
            slot, held = slot + wide, 0
        else:
            held += count
    return Slots(tuple(first), tuple(spread), slot + (1 if held or not splitters.counts else 0) + 1)


@dataclass(frozen=True)
class EvenSlots:
    """Slots of ``width`` rows each, laid over the parts in order.

    Part p begins at row ``offsets[p]`` of the layout. A single-key part is cut wherever a slot ends, since its rows are in
    order as they are; an open part goes whole to the slot of its middle row, so a slot misses its width by less
    than an open part, whose size the search made small. Single-key parts of at most ``whole`` rows go whole as well.
    Rows without a key have the last ``nulls`` slots.
    """

    offsets: tuple[int, ...]
    counts: tuple[int, ...]
    width: int
    filled: int
    nulls: int
    whole: int = 0

    @property
    def total(self) -> int:
        return self.filled + self.nulls

    def span(self, pid: int) -> tuple[int, int]:
        """First and last slot of a part."""
        at, n = self.offsets[pid], self.counts[pid]
        first, last = (at, at + max(n, 1) - 1) if pid % 2 and (n > self.whole or not self.whole) else (at + n // 2, at + n // 2)
        return min(first // self.width, self.filled - 1), min(last // self.width, self.filled - 1)

    def column(self, pid: Column, row: Column, parts: Sequence[int] | None = None) -> Column:
        """Slot of a row; ``row`` numbers rows, whatever their content, so that equal rows are dealt evenly too.

        Slots are looked up by part number, from -1 on. Where a part has several, its rows are spread evenly from
        its first place on. With ``parts``, ``pid`` counts those parts only.
        """
        parts = range(len(self.counts)) if parts is None else parts
        spans = [(self.filled, self.total - 1), *[self.span(p) for p in parts]]
        if all(a == b for a, b in spans):
            return F.get(_literal([a for a, _ in spans]), pid + 1)
        begin = [self.filled, *[o / self.width if a != b else a + 0.5 for o, (a, b) in zip([self.offsets[p] for p in parts], spans[1:], strict=True)]]
        wide = [self.nulls, *[c / self.width if a != b else 0.0 for c, (a, b) in zip([self.counts[p] for p in parts], spans[1:], strict=True)]]
        share = F.shiftrightunsigned(F.xxhash64(row), 11) * F.lit(2.0**-53)
        place = F.floor(F.get(_literal(begin, "double"), pid + 1) + share * F.get(_literal(wide, "double"), pid + 1))
        return F.least(place, F.lit(self.total - 1)).cast("int")

    def of_key(self, key: Column, splitters: SplitterSet, row: Column) -> Column:
        """Slot of a row by its key, which is searched among the splitters where the slot changes, a few for each slot, instead of all.

        Where no part has several slots it depends on the key alone, and the shuffle tells it without a column of its own.
        """
        spans = [self.span(p) for p in range(len(self.counts))]
        kept = [i for i in range(splitters.m) if len({s for span in spans[2 * i : 2 * i + 3] for s in span}) > 1]
        parts = [0, *[p for i in kept for p in (2 * i + 1, 2 * i + 2)]]
        return self.column(partition_id(key, ([splitters.keys[i] for i in kept], splitters.key_type)), row, parts)


def _literal(values, kind: str = "int") -> Column:
    """A foldable array of numbers, built by one cast of one string."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def even_slots(splitters: SplitterSet, tasks: int, whole: int = 0) -> EvenSlots:
    """As many slots as tasks, of equal width, in the order of the keys; single-key parts of at most ``whole`` rows are not cut."""
    width = max(1, -(-splitters.n // max(1, tasks)))
    return EvenSlots(splitters.offsets, splitters.counts, width, max(1, -(-splitters.n // width)), max(1, -(-splitters.nulls // width)), whole)


def own_slots(splitters: SplitterSet, tasks: int) -> Slots | None:
    """Slots that hold one key each, for sets without rows between the splitters; None where that takes more than two slots a task."""
    if splitters.breadth or not splitters.m or splitters.m > 2 * tasks:
        return None
    width, first, spread, slot = max(1, splitters.n // max(1, tasks)), [], [], 0
    for pid, count in enumerate(splitters.counts):
        wide = max(1, round(count / width)) if pid % 2 else 0
        first.append(slot)
        spread.append(max(1, wide))
        slot += wide
    return Slots(tuple(first), tuple(spread), slot + 1)


def row_number() -> Column:
    """A number for each row that does not depend on its content. A task that is run again must read its rows in the same order, as scans do."""
    return F.monotonically_increasing_id()


def task_count(df: DataFrame, splitters: SplitterSet, target_rows: int | None) -> int:
    """Tasks to fill: by the rows that one should have, or as many as shuffle partitions."""
    return max(1, -(-splitters.n // target_rows)) if target_rows else max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def partition(df: DataFrame, key: str | Column, splitters: SplitterSet, target_rows: int | None = None) -> DataFrame:
    """All rows with a ``pid`` column, each part in its slots. Without ``target_rows``, as many slots as shuffle partitions."""
    key = F.col(key) if isinstance(key, str) else key
    plan = even_slots(splitters, task_count(df, splitters, target_rows), splitters.breadth)
    rows = df.withColumn("pid", partition_id(key, splitters))
    return rows.repartitionById(plan.total, plan.column(F.col("pid"), row_number()))


def hash_with_heavy(df: DataFrame, key: str, splitters: SplitterSet, buckets: int, hashed: Column | None = None) -> DataFrame:
    """Adds ``bucket``: splitter keys have buckets of their own (buckets, buckets + 1, ...), all others are hashed to 0..buckets-1; ``hashed`` is a hash of one's own."""
    pid = partition_id(F.col(key), splitters)
    own = F.xxhash64(key) if hashed is None else hashed
    return df.withColumn("bucket", F.when(pid % 2 == 1, F.lit(buckets) + (pid - 1) / 2).otherwise(F.pmod(own, F.lit(buckets))).cast("int"))
