"""The experiments on the given tables: python experiments.py [NAME...] [--sf FOLDER] [--copies N]; prints a table for each.

search       seconds and probes by k, and by the number of rows
sizes        part sizes on uniform keys with D = 2048 and 2040, and on skewed keys
partition    seconds to place rows, by k and, in the next, by distribution and number of distinct keys
grid         gain over a full sort, and placing alone, by distribution and number of distinct keys (2, 4, 8, ... as rows allow)
sort         gain over a full sort by k
contest      total seconds: full sort, ranges with 2k+1 keys, splitters with k keys
space        bytes of the structure and share of the data
joins        balance of join work under common and one-sided splitters
hierarchy    probes of all levels over those of the finest
"""

from __future__ import annotations

import argparse
import os
import sys
import time
from statistics import median

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])

from pyspark.sql import DataFrame, SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from evencut.functions import distributions as dist  # noqa: E402
from evencut.model import SplitterSet  # noqa: E402
from evencut.operators import baselines, bounds, cdf, hierarchy, layout, measures, pair, ranges, search, sorting  # noqa: E402
from evencut.operators.assign import position  # noqa: E402
from evencut.plans.queries import COLUMNS  # noqa: E402
from evencut.sources import tables  # noqa: E402

K = 511
ROW = "(l_orderkey * 8 + l_linenumber)"


def distributions(d: int, rows: int) -> dict[str, str]:
    """Keys of each distribution with about d distinct values, from the rows of lineitem."""
    bits = max(1, d.bit_length() - 1)
    return {
        "uniform": dist.uniform(ROW, d), "sorted": f"({ROW} * {d}) div {8 * rows}", "heavy hitter": dist.heavy_hitter("(l_orderkey * 7 + l_linenumber)", dist.uniform(ROW, d)), "sequential": dist.sequential(ROW, d),
        "zipf": dist.zipf(ROW, d, dist.SPARK), "self-similar": dist.self_similar(ROW, bits, dist.SPARK), "moving cluster": dist.moving_cluster(ROW, d, 8 * rows, 1024, dist.SPARK),
    }


def consume(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def seconds(run, repeat: int = 3) -> float:
    run()
    out = []
    for _ in range(repeat):
        t = time.time()
        run()
        out.append(time.time() - t)
    return median(out)


def table(title: str, head: list[str], rows: list[tuple]) -> None:
    print(f"\n## {title}\n| {' | '.join(head)} |\n|{'---|' * len(head)}")
    for r in rows:
        print("| " + " | ".join(f"{x:.3f}" if isinstance(x, float) else str(x) for x in r) + " |", flush=True)


class Bench:
    def __init__(self, spark: SparkSession, sf: str, copies: int, powers: list[int]):
        self.spark, self.sf, self.copies = spark, sf, copies
        self.tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.lines = tables.load(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
        self.n = self.lines.count()
        self.powers = [a for a in powers if 1 << a <= 2 * self.n * copies]

    def rows(self, key: str) -> DataFrame:
        """16 bytes a row: the key and a payload, each row of the table several times, in memory."""
        df = self.lines.select(F.expr(key).cast("long").alias("key")).crossJoin(self.spark.range(self.copies)).select("key", F.col("id").alias("payload")).repartition(self.tasks).cache()
        df.count()
        return df

    def by_ranges(self, rows: DataFrame, cut: ranges.RangeSet) -> DataFrame:
        place = F.floor(position(F.col("key"), cut.keys, cut.key_type) * self.tasks / (len(cut.keys) + 1)).cast("int")
        return rows.repartitionById(self.tasks, place).sortWithinPartitions("key")

    def search(self) -> None:
        ranks, _ = search.local_keys(cdf.key_frequencies(COLUMNS["orderkey"].frame(self.spark, self.sf), "key"))
        out = []
        for k in [2**a - 1 for a in range(1, 11)]:
            before = ranks.effort.probes
            s = seconds(lambda k=k: search.optimum(ranks, k))
            out.append((k, s, (ranks.effort.probes - before) // 4))
        table("Search by k", ["k", "seconds", "probes"], out)
        out = []
        for copies in (1, 2, 4, 8, 16, 32):
            df = self.lines.crossJoin(self.spark.range(copies).withColumnRenamed("id", "copy")).select((F.expr(ROW) * 64 + F.col("copy")).alias("key"))
            for some, share in ((df.filter("key % 100 = 0"), "hundredth"), (df.filter("key % 10 = 0"), "tenth"), (df, "all")) if copies == 1 else ((df, "all"),):
                ranks, _ = search.local_keys(cdf.key_frequencies(some, "key"))
                before = ranks.effort.probes
                out.append((ranks.n, share, copies, seconds(lambda ranks=ranks: search.optimum(ranks, K)), (ranks.effort.probes - before) // 4))
        table(f"Search by rows, k={K}, on rows of the table", ["rows", "share", "copies", "seconds", "probes"], out)

    def sizes(self) -> None:
        out = []
        for name, key, k in [("uniform 2048", "l_orderkey % 2048", K), ("uniform 2040", "l_orderkey % 2040", K), *[(n, e, K) for n, e in distributions(1 << 16, self.n).items()]]:
            one = search.optimal_splitters(self.lines.select(F.expr(key).cast("long").alias("key")), "key", k)
            out.append((name, one.m, one.bound, bounds.guarantee(one.n, k), max(one.counts[1::2], default=0), measures.largest_equal_over_bound(one), measures.empty_open_parts(one), measures.equality_mass(one)))
        table(f"Part sizes, k={K}", ["keys", "m", "bound", "guarantee", "largest single-key part", "over bound", "empty open parts", "equality mass"], out)

    def partition(self) -> None:
        rows, out = self.rows(dist.uniform(ROW, 1 << 18)), []
        for k in [2**a - 1 for a in range(3, 14)]:
            one = search.optimal_splitters(rows, "key", k)
            out.append((k, seconds(lambda one=one: consume(layout.partition(rows, "key", one)), 2)))
        rows.unpersist()
        table("Placement by k, uniform, D=2^18", ["k", "seconds"], out)

    def sort(self) -> None:
        rows, out = self.rows(dist.uniform(ROW, 1 << 18)), []
        full = seconds(lambda: consume(baselines.full_sort(rows, "key")))
        for k in [2**a - 1 for a in range(3, 14)]:
            one = search.optimal_splitters(rows, "key", k)
            s = seconds(lambda one=one: consume(sorting.partition_sort(rows, "key", one)), 2)
            out.append((k, full, s, 1 - s / full))
        rows.unpersist()
        table("Sort gain by k, uniform, D=2^18", ["k", "full sort", "splitters", "gain"], out)

    def grid(self) -> None:
        out = []
        for a in self.powers:
            for name, key in distributions(1 << a, self.n).items():
                rows = self.rows(key)
                one = search.optimal_splitters(rows, "key", K)
                full, s, p = (seconds(lambda df=df: consume(df), 2) for df in (baselines.full_sort(rows, "key"), sorting.partition_sort(rows, "key", one), layout.partition(rows, "key", one)))
                out.append((name, f"2^{a}", one.m, full, s, p, 1 - s / full))
                print(*out[-1], file=sys.stderr, flush=True)
                rows.unpersist()
        table(f"Placing and sorting by distribution and D, k={K}", ["keys", "D", "m", "full sort", "splitters", "placing", "gain"], out)

    def contest(self) -> None:
        out = []
        for name in ("uniform", "heavy hitter", "zipf", "self-similar"):
            for d in (256, 4096, 1 << 16):
                rows = self.rows(distributions(d, self.n)[name])
                one, cut = search.optimal_splitters(rows, "key", K), ranges.range_splitters(rows, "key", 2 * K + 1)
                times = [seconds(run) for run in (lambda rows=rows: consume(baselines.full_sort(rows, "key")), lambda rows=rows, cut=cut: consume(self.by_ranges(rows, cut)), lambda rows=rows, one=one: consume(sorting.partition_sort(rows, "key", one)))]
                fair = [measures.task_imbalance(x) for x in (rows.repartitionByRange(self.tasks, "key"), self.by_ranges(rows, cut), sorting.partition_sort(rows, "key", one))]
                out.append((name, d, *times, *fair))
                rows.unpersist()
        table(f"Total time, k={K} against {2 * K + 1} ranges", ["keys", "D", "full sort", "ranges", "splitters", "imbalance: native ranges", "ranges", "splitters"], out)

    def space(self) -> None:
        out = [(k, measures.structure_bytes(k), measures.space(k, 1 << 30)[1], measures.space(k, 100 << 40)[1]) for k in (127, 255, 511, 1023)]
        table("Structure", ["k", "bytes", "percent of 1 GB", "percent of 100 TB"], [(a, b, f"{c:.5f}", f"{d:.2e}") for a, b, c, d in out])

    def joins(self) -> None:
        a, b = COLUMNS["custkey"].frame(self.spark, self.sf), COLUMNS["user"].frame(self.spark, self.sf)
        out = []
        for k in (7, 63):
            both = pair.optimal_pair_splitters(a, "key", b, "key", k)
            for name, one in (("common", None), ("left only", pair.single_side_splitters(a, "key", k)), ("right only", pair.single_side_splitters(b, "key", k))):
                sizes = both if one is None else pair.counted(a, "key", b, "key", SplitterSet(one.keys, one.counts, one.bound, k, one.n, one.key_type), "hash_join")
                spread = measures.cost_spread(sizes)
                out.append((k, name, int(spread["largest"]), spread["mean"], spread["largest"] / spread["mean"]))
        table("Cost of open parts of a join", ["k", "splitters", "largest", "mean", "ratio"], out)

    def hierarchy(self) -> None:
        _, probes = hierarchy.build(COLUMNS["orderkey"].frame(self.spark, self.sf), "key", 512)
        table("Probes by level", ["k", "probes"], [*probes.items(), ("all over finest", sum(probes.values()) / probes[512])])


def main() -> None:
    args = argparse.ArgumentParser(description=__doc__, formatter_class=argparse.RawDescriptionHelpFormatter)
    args.add_argument("names", nargs="*", default=[])
    args.add_argument("--sf", default="/root/testdata/sf0.1")
    args.add_argument("--copies", type=int, default=8)
    args.add_argument("--cpus", type=int, default=8)
    args.add_argument("--powers", type=int, nargs="*", default=[1, 4, 8, 12, 16, 20, 22, 24], help="of 2: numbers of distinct keys in the grid, as far as the rows allow")
    got = args.parse_args()
    spark = (
        SparkSession.builder.master(f"local[{got.cpus}]").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", str(got.cpus)).config("spark.driver.memory", "8g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    bench = Bench(spark, got.sf, got.copies, got.powers)
    for name in got.names or ["search", "sizes", "partition", "sort", "grid", "contest", "space", "joins", "hierarchy"]:
        getattr(bench, name)()
    spark.stop()


if __name__ == "__main__":
    main()
