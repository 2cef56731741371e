"""Headline timings on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

Sorting runs three ways on several key distributions: a plain sort, conventional ranges (2k+1) and splitters (k);
searches run with k up to 1023; joins and aggregations run with and without splitters.
"""

from __future__ import annotations

import contextlib
import json
import os
import sys
import time
from statistics import median

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
K = 511
COPIES = int(os.environ.get("BENCH_COPIES", "4"))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from evencut.operators import aggregate, baselines, cdf, joining, layout, measures, pair, ranges, search, sorting
    from evencut.operators.assign import partition_id
    from evencut.plans.queries import COLUMNS
    from evencut.sources import tables

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name: str, run, repeat: int = 2) -> None:
        run()
        spans = []
        for _ in range(repeat):
            t = time.time()
            run()
            spans.append(time.time() - t)
        times[name] = round(median(spans), 3)

    def consume(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    jvm = spark.sparkContext._jvm.java.lang.ProcessHandle.current().pid()

    def cpu_ns() -> int:
        """CPU time of the JVM so far; 0 where the system does not tell."""
        try:
            with open(f"/proc/{jvm}/stat") as f:
                fields = f.read().rsplit(")", 1)[1].split()
        except OSError:
            return 0
        return (int(fields[11]) + int(fields[12])) * 1_000_000_000 // os.sysconf("SC_CLK_TCK")

    def effort(name: str, run, n: int) -> None:
        """CPU nanoseconds of the process for each row, and rows a second and core."""
        run()
        began, t = cpu_ns(), time.time()
        run()
        facts[f"cpu_ns_per_row_{name}"] = round((cpu_ns() - began) / n, 1)
        facts[f"rows_per_s_core_{name}"] = round(n / (time.time() - t) / int(CPUS))

    ranks, _ = search.local_keys(cdf.key_frequencies(COLUMNS["orderkey"].frame(spark, SF), "key"))
    for k in (63, 255, 511, 1023):
        timed(f"search_k{k}", lambda k=k: search.optimum(ranks, k))
    for name in ("partkey", "w5"):
        timed(f"splitters_{name}", lambda n=name: COLUMNS[n].best(spark, SF, K))
    timed("key_cdf", lambda: consume(cdf.key_cdf(COLUMNS["orderkey"].frame(spark, SF), "key")))

    for name in ("partkey", "w3", "w5", "linenumber"):
        # each row several times, with a payload of its row number, to have some millions of rows
        rows = COLUMNS[name].frame(spark, SF).crossJoin(spark.range(COPIES).withColumnRenamed("id", "copy")).withColumn("payload", F.monotonically_increasing_id()).drop("copy").repartition(int(CPUS)).cache()
        facts[f"rows_{name}"] = rows.count()
        one = search.optimal_splitters(rows, "key", K)
        cut = ranges.range_splitters(rows, "key", 2 * K + 1)
        from evencut.model import SplitterSet

        as_ranges = SplitterSet(cut.keys, tuple(x for c in cut.counts for x in (c, 0))[: 2 * len(cut.keys) + 1], cut.largest, 2 * K + 1, one.n, cut.key_type)

        def by_ranges(rows=rows, s=as_ranges):
            from evencut.operators.assign import position

            slot = F.floor(position(F.col("key"), s.keys, s.key_type) * int(CPUS) / (len(s.keys) + 1)).cast("int")
            return rows.repartitionById(int(CPUS), slot).sortWithinPartitions("key")

        timed(f"sort_full_{name}", lambda rows=rows: consume(baselines.full_sort(rows, "key")))
        timed(f"sort_ranges_{name}", lambda: consume(by_ranges()))
        timed(f"sort_splitters_{name}", lambda rows=rows, one=one: consume(sorting.partition_sort(rows, "key", one)))
        timed(f"partition_{name}", lambda rows=rows, one=one: consume(layout.partition(rows, "key", one)))
        timed(f"assign_{name}", lambda rows=rows, one=one: consume(rows.select(partition_id(F.col("key"), one).alias("pid"))))
        facts[f"improvement_{name}"] = round(1 - times[f"sort_splitters_{name}"] / times[f"sort_full_{name}"], 3)
        facts[f"equality_mass_{name}"] = round(measures.equality_mass(one), 4)
        facts[f"breadth_{name}"] = one.breadth
        for step, df in (("full_sort", baselines.full_sort(rows, "key")), ("sort_splitters", sorting.partition_sort(rows, "key", one)), ("partition", layout.partition(rows, "key", one))):
            effort(f"{step}_{name}", lambda df=df: consume(df), facts[f"rows_{name}"])
        facts[f"imbalance_splitters_{name}"] = round(measures.task_imbalance(sorting.partition_sort(rows, "key", one)), 3)
        facts[f"imbalance_native_{name}"] = round(measures.task_imbalance(rows.repartitionByRange(int(CPUS), "key")), 3)
        facts[f"imbalance_hash_{name}"] = round(measures.task_imbalance(rows.repartition(int(CPUS), "key")), 3)
        rows.unpersist()

    orders, events = COLUMNS["custkey"].frame(spark, SF), COLUMNS["user"].frame(spark, SF)
    timed("pair_search", lambda: pair.optimal_pair_splitters(orders, "key", events, "key", 63))
    sizes = pair.optimal_pair_splitters(orders, "key", events, "key", 63)
    left, right = orders.withColumn("a", F.lit(1)), events.withColumn("b", F.lit(2))
    timed("join_plain", lambda: consume(left.join(right.hint("merge"), "key")))
    timed("join_splitters", lambda: consume(joining.split_join(left, right, "key", sizes)))
    lines = tables.load(spark, SF, "lineitem").withColumn("key", F.expr(COLUMNS["w3"].expr))
    heavy = search.optimal_splitters(lines, "key", 63)
    aggs = {"n": F.count("*"), "s": F.sum("l_extendedprice")}
    timed("aggregate_plain", lambda: consume(baselines.grouped_aggregate(lines, "key", aggs)))
    timed("aggregate_splitters", lambda: consume(aggregate.split_aggregate(lines, "key", heavy, aggs)))

    with contextlib.suppress(ImportError):
        from evencut.llm import registry

        for name, query in registry.queries().items():
            timed(name, lambda q=query: consume(q(spark, SF)), 1)

    print(json.dumps({"metric": "sum of median query seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "facts": facts, "sf": os.path.basename(SF).removeprefix("sf"), "cpus": int(CPUS)}))
    spark.stop()


if __name__ == "__main__":
    main()
