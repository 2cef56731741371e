"""Mixing sources to target weights by weighted fair queueing.

Documents of a source queue in a hashed order, up to ``max_passes`` times in a row. A copy's virtual finish
time is the source's words up to and including it, divided by the source's target. Copies of all sources are
range-partitioned by virtual finish time, the ranges' words are added up in order, and the range in which the budget is
spent is sorted and truncated. The mixture is sorted by virtual finish time over all partitions.

Running sums are taken in two steps, inside cells and over cells. There are about as many cells as a cell has rows, the
square root of the table's rows, so neither step ever has a task that grows with the table.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import blank_word_count, durable, unpacked

#: Bits of the hash that orders a source's documents.
KEY_BITS = 60


@dataclass(frozen=True)
class MixRule:
    weights: tuple[int, ...] = (5, 2, 1)
    max_passes: int = 3
    budget_share: float = 1.0
    seed: str = "mix"


def source_targets(sizes: DataFrame, rule: MixRule = MixRule()) -> DataFrame:
    """(source, _source_rank, source_size, target) from (source, size) rows.

    Sources in code point order, null last, take the weights in turn. Targets share the budget by weight; none
    exceeds ``max_passes`` times its source, and what is cut off goes to the others by weight. One row a source.
    """
    by_source = sizes.groupBy("source").agg(F.coalesce(F.sum("size"), F.lit(0)).cast("long").alias("source_size"))
    rank = Window.orderBy(F.col("source").asc_nulls_last())
    weights = F.array(*[F.lit(w) for w in rule.weights])
    ranked = by_source.withColumn("_source_rank", F.row_number().over(rank)).withColumn("_weight", F.get(weights, (F.col("_source_rank") - 1) % len(rule.weights)))
    ranked = ranked.withColumn("_most", F.col("source_size") * rule.max_passes)
    by_level = Window.orderBy(F.col("_most") / F.col("_weight"), "_source_rank")
    earlier, later = by_level.rowsBetween(Window.unboundedPreceding, -1), by_level.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    total = F.sum("source_size").over(everything) * F.lit(rule.budget_share)
    ranked = ranked.withColumn("_level", (total - F.coalesce(F.sum("_most").over(earlier), F.lit(0))) / F.sum("_weight").over(later))
    ranked = ranked.withColumn("_full", F.col("_most") <= F.col("_level") * F.col("_weight"))
    # the first source that does not reach its cap fixes the level of all that follow
    at = F.min(F.when(~F.col("_full"), F.struct(F.col("_most") / F.col("_weight"), F.col("_source_rank"), F.col("_level").alias("level")))).over(everything)
    ranked = ranked.withColumn("_open_level", at["level"])
    target = F.when(F.col("_full") | F.col("_open_level").isNull(), F.col("_most").cast("double")).otherwise(F.least(F.col("_most").cast("double"), F.col("_open_level") * F.col("_weight")))
    return ranked.select("source", "_source_rank", "source_size", target.alias("target"))


def _queued(rows: DataFrame, targets: DataFrame, cells: int, rule: MixRule) -> DataFrame:
    """Adds the source's figures and _reached, the source's words up to and including the row in hashed order. ``cells`` is a power of two."""
    name = F.struct(F.col("source"))  # a struct is never null, so the null source joins and groups like any other
    rows = rows.withColumn("_cell", F.shiftright("key", KEY_BITS - (cells.bit_length() - 1))).withColumn("_name", name)
    targets = targets.withColumn("_name", name).drop("source")
    cell_sizes = rows.groupBy("_name", "_cell").agg(F.sum("size").alias("_words"))
    before = Window.partitionBy("_name").orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)
    starts = cell_sizes.select("_name", "_cell", F.coalesce(F.sum("_words").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("_name", "_cell").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.withColumn("_inside", F.sum("size").over(inside)).join(starts, ["_name", "_cell"]).join(targets, "_name")
    return out.withColumn("_reached", F.col("_before") + F.col("_inside")).drop("_name", "_cell", "_before", "_inside")


def _finish(turn: int) -> Column:
    return (F.col("_reached") + F.col("source_size") * turn).cast("double") / F.col("target")


def _ticket(turn: int) -> Column:
    return F.struct(_finish(turn).alias("at"), F.col("_source_rank").alias("rank"), F.col("_reached").alias("reached"), F.lit(turn).alias("turn"))


@dataclass(frozen=True)
class MixPlan:
    """Targets, and the last ticket that the budget pays for (None: nothing to take)."""

    targets: DataFrame
    last: tuple | None
    cells: int
    rule: MixRule


def plan_mix(sizes: DataFrame, rule: MixRule = MixRule()) -> MixPlan:
    """Fixes the cut from (doc_id, source, size, key) rows. The driver gets single rows only."""
    rows, words = sizes.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0)).cast("long")).first()
    cells = 1 << ((rows.bit_length() + 1) // 2)
    targets = durable(source_targets(sizes, rule))
    queued = _queued(sizes.filter("size > 0"), targets, cells, rule).filter("target > 0")
    tickets = queued.select("size", F.explode(F.array(*[_ticket(t) for t in range(rule.max_passes)])).alias("ticket"))
    bins = 4 * cells
    tickets = tickets.withColumn("bin", F.least(F.floor(F.col("ticket.at") * bins), F.lit(4 * bins)).cast("int"))
    budget = words * rule.budget_share
    by_bin = tickets.groupBy("bin").agg(F.sum("size").alias("words"))
    upto = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)  # over the ranges, not the rows
    crossing = by_bin.withColumn("upto", F.sum("words").over(upto)).filter(F.col("upto") > budget).orderBy("bin").first()
    if crossing is None:
        last = tickets.agg(F.max("ticket")).first()[0]
    else:
        inside = tickets.filter(F.col("bin") == crossing["bin"])
        run = F.sum("size").over(Window.orderBy("ticket").rowsBetween(Window.unboundedPreceding, 0)) + (crossing["upto"] - crossing["words"])
        last = inside.withColumn("run", run).filter(F.col("run") <= budget).agg(F.max("ticket")).first()[0]
        last = last or tickets.filter(F.col("bin") < crossing["bin"]).agg(F.max("ticket")).first()[0]
    return MixPlan(targets, tuple(last) if last else None, cells, rule)


def apply_mix(rows: DataFrame, plan: MixPlan) -> DataFrame:
    """Adds source_size, target, _tickets (of all copies that the mix takes) and _first (the first copy's) to rows with doc_id, source, size and key."""
    out = _queued(rows, plan.targets, plan.cells, plan.rule)
    every = [F.when((F.col("size") > 0) & (F.col("target") > 0), _ticket(t)) for t in range(plan.rule.max_passes)]
    out = out.withColumn("_first", every[0])
    if plan.last is None:
        return out.withColumn("_tickets", F.filter(F.array(every[0]), lambda x: F.lit(False)))
    at, rank, reached, turn = plan.last
    last = F.struct(F.lit(at).cast("double").alias("at"), F.lit(rank).cast("int").alias("rank"), F.lit(reached).cast("long").alias("reached"), F.lit(turn).cast("int").alias("turn"))
    return out.withColumn("_tickets", F.filter(F.array(*every), lambda x: x.isNotNull() & (x <= last)))


def sized(docs: DataFrame, rule: MixRule = MixRule()) -> DataFrame:
    """(doc_id, source, size, key, _row): words, and the hash of doc_id and text that orders a source; _row has all columns."""
    digest = F.md5(F.concat(F.lit(rule.seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.md5(F.coalesce(F.col("_row.text"), F.lit("")))))
    rows = docs.select(F.struct(*docs.columns).alias("_row")).select(F.col("_row.doc_id").cast("long").alias("doc_id"), F.col("_row.source").alias("source"), blank_word_count(F.col("_row.text")).alias("size"), "_row")
    return rows.withColumn("key", F.conv(F.substring(digest, 1, KEY_BITS // 4), 16, 10).cast("long"))


def mix_report(docs: DataFrame, rule: MixRule = MixRule()) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, source, text): its size, its source's size and target, the words taken, the
    copies taken and the virtual finish time of its first copy (null where there is nothing to take).

    Null and empty texts have size 0 and nothing to take; the null source is a source like any other, last in
    order. Reruns agree: the order hashes doc_id and text, and rows equal in both are interchangeable. An empty table
    gives no rows; other columns are ignored.
    """
    sizes = durable(sized(docs, rule).drop("_row"))
    out = apply_mix(sizes, plan_mix(sizes, rule))
    copies = F.size("_tickets")
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * copies).cast("long").alias("taken"), copies.alias("copies"), F.col("_first.at").alias("finish"))


def mixed(docs: DataFrame, rule: MixRule = MixRule()) -> DataFrame:
    """The mixture itself: the rows of ``docs``, with all their columns, each as often as the mix takes it, in the order of virtual finish times.

    Rows without words never come; an empty table gives no rows; odd rows otherwise as in ``mix_report``.
    """
    plan = plan_mix(durable(sized(docs, rule).drop("_row")), rule)
    out = apply_mix(sized(docs, rule), plan).select("_row", F.explode("_tickets").alias("_ticket"))
    return unpacked(out.orderBy("_ticket"), docs.columns)
