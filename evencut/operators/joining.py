"""Joins by splitters: parts are placed in tasks of known cost, heavy keys are cut, and each side is read and shuffled once."""

from __future__ import annotations

from dataclasses import dataclass
from heapq import heapify, heapreplace
from itertools import accumulate

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import PairSplitters, SplitterSet
from . import costs
from .assign import partition_id
from .layout import _literal, row_number

#: Kinds of join that may copy the rows of a side: only the side that is not preserved. A full join copies the smaller side
#: of a key that both tables have: none of its rows can stay without a partner.
COPIES = {"inner": "both", "left": "right", "right": "left", "full": "both", "left_semi": "right", "left_anti": "right"}


@dataclass(frozen=True)
class JoinPlan:
    """For each part: the tasks of its pieces, whether the left side is the one that is cut, and the cost of a piece."""

    tasks: tuple[tuple[int, ...], ...]
    cut_left: tuple[bool, ...]
    costs: tuple[int, ...]
    total: int

    @property
    def loads(self) -> list[int]:
        """Cost of each task."""
        out = [0] * self.total
        for places, cost in zip(self.tasks, self.costs, strict=True):
            for t in places:
                out[t] += cost
        return out


def join_plan(sizes: PairSplitters | SplitterSet, tasks: int, how: str = "inner", max_rows_per_task: int | None = None, cost: str | costs.Cost | None = None) -> JoinPlan:
    """Deals the parts to tasks by cost, the dearest first, each to the task with the least so far.

    A single-key part that costs more than a task's share is cut into pieces: one side's rows are dealt to them, the other's
    copied. Open parts stay whole; none costs more than the bound of the search, so no task has more than its share and
    one part or piece. With one table's counts alone, parts are dealt by rows and nothing is cut.
    """
    if isinstance(sizes, SplitterSet):
        left, right, of = sizes.counts, (0,) * len(sizes.counts), costs.total.of
    else:
        name = cost if cost is not None else sizes.cost_name
        left, right, of = sizes.left, sizes.right, (costs.NAMED[name]() if isinstance(name, str) else name).of
    spent = [int(of(a, b)) for a, b in zip(left, right, strict=True)]
    share = max(1, -(-sum(spent) // max(1, tasks)))
    pieces, cut_left, each = [], [], []
    for pid, (a, b) in enumerate(zip(left, right, strict=True)):
        on_left = {"both": a >= b, "right": True, "left": False}[COPIES[how]]
        n, whole = 1, a if on_left else b
        if pid % 2 and a and b and not isinstance(sizes, SplitterSet):
            if max_rows_per_task:
                n = max(1, -(-whole // max_rows_per_task))
            else:
                piece = lambda n, a=a, b=b, on_left=on_left: int(of(-(-a // n) if on_left else a, b if on_left else -(-b // n)))
                while n < min(tasks, whole) and piece(n) > share:
                    n *= 2
                n = min(n, tasks, whole)
        part = -(-whole // n)
        pieces.append(n)
        cut_left.append(on_left)
        each.append(int(of(part if on_left else a, b if on_left else part)))
    heap = [(0, t) for t in range(max(1, tasks))]
    heapify(heap)
    places: list[tuple[int, ...]] = [()] * len(pieces)
    for pid in sorted(range(len(pieces)), key=lambda p: (-each[p], p)):
        own = []
        for _ in range(pieces[pid]):
            load, t = heap[0]
            own.append(t)
            heapreplace(heap, (load + each[pid], t))
        places[pid] = tuple(own)
    return JoinPlan(tuple(places), tuple(cut_left), tuple(each), max(1, tasks))


def _placed(rows: DataFrame, on: str, keys, kind, plan: JoinPlan, left: bool) -> DataFrame:
    """Rows with __task and __piece, the copied ones once for each piece of their part; rows without a key are dealt over all tasks."""
    rows = rows.withColumn("__pid", partition_id(F.col(on), (keys, kind)))
    sizes = [len(x) for x in plan.tasks]
    starts = [0, *accumulate(sizes)][:-1]
    flat, first = _literal([t for x in plan.tasks for t in x]), _literal(starts)
    pid, row = F.col("__pid"), F.xxhash64(row_number())
    begin, piece = F.get(first, pid), F.lit(0)
    if max(sizes, default=1) > 1:
        n = F.get(_literal(sizes), pid)
        dealt = F.pmod(row, n.cast("long")).cast("int")
        cut_here = F.get(_literal([int(c == left) for c in plan.cut_left]), pid) == 1
        rows = rows.withColumn("__piece", F.when((pid < 0) | (n == 1), F.array(F.lit(0))).when(cut_here, F.array(dealt)).otherwise(F.sequence(F.lit(0), n - 1)))
        rows = rows.withColumn("__copied", F.size("__piece") > 1).withColumn("__piece", F.explode("__piece"))
        piece = F.col("__piece")
    else:
        rows = rows.withColumn("__piece", F.lit(0)).withColumn("__copied", F.lit(False))
    task = F.when(pid < 0, F.pmod(row, F.lit(plan.total)).cast("int")).otherwise(F.get(flat, begin + piece))
    return rows.withColumn("__task", task).drop("__pid")


def split_join(left: DataFrame, right: DataFrame, on: str, splitters: PairSplitters | SplitterSet, how: str = "inner", max_rows_per_task: int | None = None, hint: str | None = None, tasks: int | None = None) -> DataFrame:
    """Join on one column of the same name. Same rows as ``left.join(right, on, how)``; columns: on, left's, right's.

    Every part goes to the task that ``join_plan`` gives it, on both sides, so the join needs no other exchange and no task
    costs much more than its share. Single-key parts beyond a share, or with more rows than ``max_rows_per_task``,
    are cut. For full joins the counts must be those of the two tables.
    """
    if hint == "broadcast":
        return left.join(right.hint(hint), on, how)  # nothing is placed where one side goes everywhere
    keys, kind = splitters.keys, splitters.key_type
    plan = join_plan(splitters, tasks or int(left.sparkSession.conf.get("spark.sql.shuffle.partitions")), how, max_rows_per_task)
    a, b = _placed(left, on, keys, kind, plan, True), _placed(right, on, keys, kind, plan, False)
    names = [on, *[c for c in left.columns if c != on]]
    single = how in ("left_semi", "left_anti")
    names += [] if single else [c for c in right.columns if c != on]
    a = a.repartitionById(plan.total, F.col("__task"))
    b = b.repartitionById(plan.total, F.col("__task"))
    by = [on, "__task", "__piece"]
    if single:
        # against distinct keys in place: Spark would push a semi-join below the placement
        b = b.select(*by).distinct().withColumn("__right", F.lit(True))
        out = a.join(b.hint(hint) if hint else b, by, "inner" if how == "left_semi" else "left")
        return (out if how == "left_semi" else out.filter(F.col("__right").isNull())).select(*names)
    if how == "full":
        a, b = a.withColumnRenamed("__copied", "__copied_left"), b.withColumnRenamed("__copied", "__copied_right")
        a, b = a.withColumn("__left", F.lit(True)), b.withColumn("__right", F.lit(True))
    else:
        a, b = a.drop("__copied"), b.drop("__copied")
    out = a.join(b.hint(hint) if hint else b, by, how)
    if how == "full":
        # a copied row has its partners in the pieces where the other side's rows are
        lonely = (F.col("__copied_left") & F.col("__right").isNull()) | (F.col("__copied_right") & F.col("__left").isNull())
        out = out.filter(~F.coalesce(lonely, F.lit(False)))
    return out.select(*names)


def range_join(df: DataFrame, key: str | Column, ranges: DataFrame, low: str, high: str, splitters: SplitterSet) -> DataFrame:
    """Rows joined to the ranges [low, high) that hold their key: an equi-join on part numbers, then a check.

    A range goes to every part it meets, at most 2m+1, so no pair outside a common part is compared.
    """
    column = F.col(key) if isinstance(key, str) else key
    spread = ranges.withColumn("pid", F.explode(F.sequence(partition_id(F.col(low), splitters), partition_id(F.col(high), splitters))))
    rows = df.withColumn("pid", partition_id(column, splitters))
    return rows.join(spread, "pid").filter((F.col(low) <= column) & (column < F.col(high))).drop("pid")


def as_of_splitter(df: DataFrame, key: str, splitters: SplitterSet) -> DataFrame:
    """Adds ``as_of``: the largest splitter at or below the key."""
    from .assign import key_array, position

    at = position(F.col(key), splitters.keys, splitters.key_type)
    return df.withColumn("as_of", F.when(at > 0, F.get(key_array(splitters.keys, splitters.key_type), at - 1)))
