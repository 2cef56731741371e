"""Operators on Spark: assignment, placement, sorting, joins, maintenance, estimates, storage and streams."""

import datetime
import random

import pytest
from pyspark.sql import functions as F

from evencut import optimal_splitters, partition_id
from evencut.functions import distributions
from evencut.operators import aggregate, assign, cdf, estimate, hierarchy, joining, layout, maintain, measures, multidim, online, pair, prune, ranges, search, sorting
from evencut.operators.baselines import quantile_splitters
from evencut.sources import store, tables

EXAMPLE = [1, 1, 1, 2, 2, 2, 2, 2, 2, 2, 4, 5, 6, 7, 8]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_example(spark):
    df = tables.literal(spark, EXAMPLE)
    one = optimal_splitters(df, "key", 3)
    assert (one.bound, one.keys, one.counts) == (2, (1, 2, 6), (0, 3, 0, 7, 2, 1, 2))
    assert quantile_splitters(df, "key", 3) == [2, 2, 5] and quantile_splitters(df, "key", 3, dedup=True) == [2, 5]
    assert ranges.range_splitters(df, "key", 3).counts == (3, 7, 3, 2)
    assert ranges.range_splitters(df, "key", 3, mode="minmax").largest == 7
    for k, bound, keys in ((0, 15, ()), (1, 5, (2,)), (2, 3, (2, 7)), (5, 1, (1, 2, 5, 7)), (7, 0, (1, 2, 4, 5, 6, 7, 8))):
        got = optimal_splitters(df, "key", k)
        assert (got.bound, got.keys) == (bound, keys)
    assert optimal_splitters(df, "key", 7, min_bound=1).keys == (1, 2, 5, 7)


@pytest.mark.parametrize(
    ("values", "kind"),
    [
        ([5, 10, 15, 20, 25, 30, 35, None, -(2**63), 2**63 - 1], "long"), ([0.0, -0.0, 1.5, float("nan"), float("inf"), -2.5, None, 7.0], "double"),
        (["", "a", "ab", "b", "é", "z" * 300, None], "string"), ([datetime.datetime(2024, 1, d) for d in range(1, 9)] + [None], "timestamp_ntz"), ([datetime.date(2024, 1, d) for d in range(1, 9)], "date"),
    ],
)
def test_partition_id_methods(spark, values, kind):
    df = tables.literal(spark, values * 3, kind)
    one = optimal_splitters(df, "key", 3, count_nulls=True)
    ids = {m: sorted(r[0] for r in df.select(partition_id(F.col("key"), one, m)).collect()) for m in ("search", "hof", "case", "linear")}
    assert ids["search"] == ids["hof"] == ids["case"] == ids["linear"]
    counts = [ids["hof"].count(p) for p in range(2 * one.m + 1)]
    assert tuple(counts) == one.counts and ids["hof"].count(-1) == one.nulls
    if kind == "long":
        assert sorted(r[0] for r in df.select(partition_id(F.col("key"), one, "arrow")).collect()) == ids["hof"]


def test_partition_id_values(spark):
    df = tables.literal(spark, [5, 10, 15, 20, 25, 30, 35, None])
    got = [r[0] for r in df.select(partition_id(F.col("key"), ((10, 20, 30), df.schema["key"].dataType))).collect()]
    assert got == [0, 1, 2, 3, 4, 5, 6, -1]
    many = tuple(range(0, 3000, 3))
    got = spark.range(100).select("id", partition_id(F.col("id"), (many, df.schema["key"].dataType)).alias("p")).collect()
    assert all(r.p == 2 * (r.id // 3 + 1) - (r.id % 3 == 0) for r in got)
    assert assign.padded([1, 2, 3, 4]) == ([1, 2, 3, 4, 4, 4, 4], 3)


def test_edges(spark):
    empty = tables.literal(spark, [])
    one = optimal_splitters(empty, "key", 3)
    assert one.counts == (0,) and one.m == 0 and cdf.key_cdf(empty, "key").count() == 0
    assert sorting.partition_sort(empty, "key", one).count() == 0
    assert measures.task_imbalance(empty) == 0
    same = tables.literal(spark, [7] * 50)
    assert optimal_splitters(same, "key", 1).counts == (0, 50, 0)
    assert search.refine_column(empty, "key", 3)[0].m == 0


def test_refine_and_certified(spark):
    rng = random.Random(3)
    df = tables.literal(spark, [rng.choice([rng.randrange(5000), 7]) for _ in range(6000)])
    best = optimal_splitters(df, "key", 9)
    for budget in (20, 200):
        got, effort = search.refine_column(df, "key", 9, budget=budget)
        assert got == best and effort.rows > 0
    for anchors in (30, 300):
        one, low, high = search.certified(cdf.key_cdf(df, "key"), 9, anchors)
        assert low <= best.bound <= high and one.breadth <= high <= low + 2 * (6000 // anchors) + 1


def test_one_exchange_and_order(spark):
    rng = random.Random(1)
    df = tables.literal(spark, [rng.choice([rng.randrange(1000), 500, None]) for _ in range(3000)])
    one = optimal_splitters(df, "key", 7)
    out = sorting.partition_sort(df, "key", one, target_rows=200)
    assert plan_of(out).count("Exchange") == 1
    tasks = out.select("key", F.spark_partition_id().alias("t")).collect()
    keys = [r.key for t in sorted({r.t for r in tasks}) for r in tasks if r.t == t]
    numbers = [k for k in keys if k is not None]
    assert numbers == sorted(numbers) and keys[len(numbers) :] == [None] * (len(keys) - len(numbers))


def test_slots():
    from evencut.model import SplitterSet
    from pyspark.sql.types import LongType

    one = SplitterSet((5, 9), (40, 1000, 30, 10, 20), 40, 2, 1100, LongType())
    plan = layout.slots(one, 100)
    assert plan.spread == (1, 10, 1, 1, 1) and plan.first[0] == 0 and plan.first[1] == 1 and plan.first[2] == plan.first[4] == 11 and plan.total == 13


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "left_semi", "left_anti"])
@pytest.mark.parametrize("most", [None, 5])
def test_split_join(spark, how, most):
    rng = random.Random(4)
    pick = lambda: rng.choice([rng.randrange(30), 3, 3, None])
    a = spark.createDataFrame([(pick(), i) for i in range(150)], "key long, x int")
    b = spark.createDataFrame([(pick(), i) for i in range(120)], "key long, y int")
    sizes = pair.optimal_pair_splitters(a, "key", b, "key", 4)
    got = joining.split_join(a, b, "key", sizes, how, max_rows_per_task=most)
    want = a.join(b, "key", how)
    assert got.columns == want.columns and sorted(map(str, got.collect())) == sorted(map(str, want.collect()))


def test_aggregate_and_ranks(spark):
    rng = random.Random(5)
    df = spark.createDataFrame([(rng.choice([1, rng.randrange(100)]), i) for i in range(500)], "key long, x int")
    one = optimal_splitters(df, "key", 5)
    want = df.groupBy("key").agg(F.count("*").alias("n"), F.sum("x").alias("s"))
    for by_part in (True, False, None):
        got = aggregate.split_aggregate(df, "key", one, {"n": F.count("*"), "s": F.sum("x")}, by_part)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    named = df.withColumn("key", F.concat(F.lit("k"), F.col("key").cast("string")))
    got = aggregate.split_aggregate(named, "key", optimal_splitters(named, "key", 5), {"n": F.count("*")})
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, named.groupBy("key").count().collect()))
    keys = sorted(r.key for r in df.collect())
    assert all(r["rank"] == keys.index(r.key) + 1 for r in sorting.global_rank(df, "key", one).collect())
    for q in (0.01, 0.3, 0.5, 0.99, 1.0):
        assert sorting.exact_quantile(df, "key", one, q) == keys[-int(-q * 500 // 1) - 1]
    assert [r.key for r in sorting.top_k(df, "key", one, 20).collect()] == keys[::-1][:20]
    assert sorted(r.key for r in sorting.page(df, "key", one, 130, 50).collect()) == keys[130:180]


def test_estimates_hold(spark):
    rng = random.Random(6)
    values = [int(rng.gauss(500, 100)) for _ in range(2000)]
    one = optimal_splitters(tables.literal(spark, values), "key", 15)
    for _ in range(200):
        a = rng.randrange(100, 900)
        b = a + rng.randrange(1, 300)
        true, e = sum(a <= v < b for v in values), estimate.range_rows(one, a, b)
        assert e.low <= true <= e.high and e.low <= e.value <= e.high
        first, last = prune.pids_for_range(one, a, b)
        assert all(first <= prune.part_of(one, v) <= last for v in values if a <= v < b)
    assert all(estimate.eq_rows(one, k).value == values.count(k) for k in one.keys)


def test_hierarchy(spark):
    df = tables.numbers(spark, 20_000, key="i").select("key")
    levels, probes = hierarchy.build(df, "key", 64)
    assert all(levels[k] == optimal_splitters(df, "key", k) for k in levels)
    assert sum(probes.values()) <= 2.5 * probes[64]
    assert hierarchy.choose(levels, rows=levels[8].breadth).k == 8 and hierarchy.choose(levels, parts=9).k == 4
    assert hierarchy.subset(levels[64], 8).breadth >= levels[8].bound


def test_maintenance(spark):
    rng = random.Random(7)
    base = tables.literal(spark, [rng.randrange(100) for _ in range(500)])
    one = optimal_splitters(base, "key", 5)
    delta = spark.createDataFrame([(rng.randrange(120), "+") for _ in range(200)] + [(r.key, "-") for r in base.limit(50).collect()], "key long, op string")
    new = maintain.apply(one, delta, op="op")
    assert new.n == 650 and new.keys == one.keys and new.bound == new.breadth
    assert not maintain.needs_rebuild(one)
    burst = maintain.apply(one, tables.literal(spark, [1000] * 900 + [1001] * 900))
    assert maintain.needs_rebuild(burst)
    rows = base.union(tables.literal(spark, [1000] * 900 + [1001] * 900))
    assert maintain.refresh(rows, "key", burst).breadth <= 500 and maintain.refresh(rows, "key", one) is one
    with pytest.raises(ValueError, match="never counted"):
        maintain.apply(one, spark.createDataFrame([(one.keys[0], "-")] * 600, "key long, op string"), op="op")


def test_two_dimensions(spark, sf):
    df = tables.load(spark, sf, "lineitem").select("l_partkey", "l_suppkey")
    rows, sx, sy = multidim.grid(df, "l_partkey", "l_suppkey", 3, 4)
    cells = multidim.cells(rows).collect()
    assert len(cells) <= 7 * 9 and sum(c.cnt for c in cells) == df.count()
    assert tuple(sum(c.cnt for c in cells if c.px == p) for p in range(7)) == sx.counts and sy.m == 4
    assert multidim.shares({0: 1.0, 1: 3.0, 2: 0.0}, 6) == {0: 2, 1: 4, 2: 0} and sum(multidim.shares({0: 1, 1: 1, 2: 1}, 7).values()) == 7
    sx, ys = multidim.nested_splitters(df, "l_partkey", "l_suppkey", 2, 2)
    for px in range(5):
        inside = df.filter(partition_id(F.col("l_partkey"), sx) == px)
        assert tuple(r.key for r in ys.filter(f"px = {px}").orderBy("ordinal").collect()) == optimal_splitters(inside, "l_suppkey", 2).keys
    assert multidim.nested_splitters(df, "l_partkey", "l_suppkey", 2, 2, budget=9)[1].count() <= 9


def test_samples_find_heavy_keys(spark):
    df = spark.range(20_000).select(F.when(F.col("id") % 2 == 0, 0).otherwise(F.col("id")).alias("key"), "id")
    for size in ("10k", "sqrt", 500):
        assert [r.key for r in online.heavy_keys(df, "key", 0.3, 15, size, F.col("id")).collect()] == [0]
        assert 0 in online.sampled_splitters(df, "key", 15, size, F.col("id")).keys
    assert 1 <= online.evaluate(df, "key", 7, "10k", F.col("id")) < 4


def test_storage(spark, sf, tmp_path):
    df = tables.load(spark, sf, "lineitem").select("l_shipdate", "l_partkey")
    one = optimal_splitters(df, "l_shipdate", 7)
    store.save(spark, one, str(tmp_path / "set"))
    assert store.load(spark, str(tmp_path / "set")) == one
    parts = optimal_splitters(df, "l_partkey", 7)
    store.write_partitioned(df, "l_partkey", parts, str(tmp_path / "laid"))
    laid = spark.read.parquet(str(tmp_path / "laid"))
    found = prune.scan_range(laid, parts, "l_partkey", 50, 90)
    assert found.count() == df.filter("l_partkey >= 50 and l_partkey < 90").count()
    assert "PartitionFilters: [isnotnull(pid" in plan_of(found)
    df.write.csv(str(tmp_path / "csv"), header=True)
    assert tables.read(spark, str(tmp_path / "csv"), "csv", "l_shipdate string, l_partkey long").count() == df.count()


def test_profiles(spark):
    df = spark.range(2048 * 4).select((F.col("id") % 2048).alias("key"))
    one = optimal_splitters(df, "key", 511)
    assert one.bound == 16 and measures.structure_bytes(511) == 8180 and round(measures.space(511, 1 << 30)[1], 5) == 0.00076
    keys = measures.keys_per_part(df, "key", one).agg(F.max("n_keys")).first()[0]
    assert one.m <= 511 and keys == 4
    zipf = tables.numbers(spark, 40_000, key=distributions.zipf("i", 2048, distributions.SPARK))
    heavy = optimal_splitters(zipf, "key", 511)
    assert measures.largest_equal_over_bound(heavy) > 3 and measures.equality_mass(heavy) > 0.25


def test_stream_counts_and_late_rows(spark, tmp_path):
    from evencut.streaming import counts

    base = datetime.datetime(2024, 1, 1)
    batches = [[(base + datetime.timedelta(hours=h), h % 5) for h in range(0, 10)], [(base + datetime.timedelta(hours=h), h % 5) for h in (30, 31, 2)], [(base + datetime.timedelta(hours=h), h % 5) for h in (60, 3)]]
    one = optimal_splitters(spark.createDataFrame([(i % 5,) for i in range(20)], "user long"), "user", 2)
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, "ts timestamp_ntz, user long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        events = tables.stream(spark, str(tmp_path / "in"), "ts timestamp_ntz, user long")
        out = counts.windowed(events, "user", one, "1 day")
        out.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        del i
    got = {}
    for r in spark.read.parquet(str(tmp_path / "out")).collect():
        got[r.start] = got.get(r.start, 0) + r.cnt
    # the row of hour 3 comes when the watermark is past its window, the one of hour 2 may still be counted with it or not
    assert got[base] in (10, 11) and got[base + datetime.timedelta(days=1)] == 2


def test_equal_rows_are_spread(spark):
    """Keys alone, one of them half of the rows: no slot beyond 1.3 times the mean, in layouts and joins."""
    df = spark.range(20_000).select(F.when(F.col("id") % 2 == 0, 7).otherwise(F.col("id")).alias("key"))
    one = optimal_splitters(df, "key", 31)
    for out in (layout.partition(df, "key", one, 2_500), sorting.partition_sort(df, "key", one, 2_500), df.repartitionById(9, layout.own_slots(optimal_splitters(df.filter("key = 7"), "key", 1), 8).column(partition_id(F.col("key"), ((7,), df.schema["key"].dataType)), layout.row_number())).filter("key = 7")):
        sizes = [r["count"] for r in out.groupBy(F.spark_partition_id()).count().collect()]
        assert max(sizes) <= 1.3 * sum(sizes) / 8 and len(sizes) >= 7
    other = spark.range(3_000).select((F.col("id") % 300).alias("key"))
    for how in ("inner", "left", "full"):
        sizes = pair.optimal_pair_splitters(df, "key", other, "key", 31)
        plan = joining.join_plan(sizes, 8, how)
        assert len(plan.tasks[2 * sizes.keys.index(7) + 1]) > 1
        placed = joining._placed(df, "key", sizes.keys, sizes.key_type, plan, True).groupBy("__task").count().collect()
        assert max(r["count"] for r in placed) <= 1.3 * 20_000 / 8 + max(sizes.left[0::2])


def test_slots_in_order():
    from evencut.model import SplitterSet
    from pyspark.sql.types import LongType

    rng = random.Random(2)
    for _ in range(200):
        m = rng.randrange(0, 12)
        counts = tuple(rng.randrange(0, 50) if p % 2 == 0 else rng.choice([1, 5, 400]) for p in range(2 * m + 1))
        one = SplitterSet(tuple(range(m)), counts, max(counts[0::2]), m, sum(counts), LongType())
        for tasks in (1, 3, 8):
            plan = layout.even_slots(one, tasks)
            spans = [plan.span(p) for p, c in enumerate(counts) if c]
            assert all(a <= b for a, b in spans) and all(x[1] <= y[0] for x, y in zip(spans, spans[1:], strict=False))
            assert plan.filled <= tasks and all(0 <= a and b < plan.filled for a, b in spans)


def test_slots_told_by_few_keys(spark):
    """The slot of a key is the same by all part numbers and by the borders of the slots; single keys up to the largest open part stay whole."""
    from evencut.model import SplitterSet
    from pyspark.sql.types import LongType

    rng = random.Random(5)
    df = spark.range(-1, 41).selectExpr("nullif(id, -1) as key")
    for _ in range(6):
        m = rng.randrange(0, 20)
        counts = tuple(rng.randrange(0, 50) if p % 2 == 0 else rng.choice([1, 5, 45]) for p in range(2 * m + 1))
        one = SplitterSet(tuple(range(1, 2 * m, 2)), counts, max(counts[0::2]), m, sum(counts), LongType())
        plan = layout.even_slots(one, 5, max(45, one.breadth))
        spans = [plan.span(p) for p in range(len(counts))]
        assert all(a == b for a, b in spans) and spans == sorted(spans)
        by_part, by_key = plan.column(partition_id(F.col("key"), one), layout.row_number()), plan.of_key(F.col("key"), one, layout.row_number())
        assert df.filter(by_part != by_key).count() == 0


@pytest.mark.parametrize("kind", ["long", "double", "date", "string"])
def test_sort_of_mixed_parts(spark, kind):
    """Heavy, light and missing keys, with so many splitters that some of them fall between slots: one shuffle, all rows, in order."""
    value = {"long": "v", "double": "if(v = 399, double('nan'), cast(v as double))", "date": "date_add(date'2024-01-01', cast(v as int))", "string": "lpad(v, 4, '0')"}[kind]
    df = spark.range(4_000).selectExpr("case when id % 3 = 0 then 250 when id % 50 = 1 then null else id * 7919 % 400 end as v", "id as x").selectExpr(f"{value} as key", "x")
    one = optimal_splitters(df, "key", 31)
    out = sorting.partition_sort(df, "key", one, 400)
    assert one.breadth and plan_of(out).count("Exchange") == 1
    got = [tuple(r) for r in out.collect()]
    want = [r["key"] for r in df.filter("key is not null").orderBy("key").collect()]
    assert repr([k for k, _ in got]) == repr(want + [None] * (4_000 - len(want))) and sorted(x for _, x in got) == list(range(4_000))


def test_single_keys_are_not_sorted(spark):
    """Where splitters are all keys, no plan has a Sort, whatever the type, and the rows are still in order."""
    for kind in ("long", "double", "string", "date"):
        value = {"long": "id % 7", "double": "cast(id % 7 as double)", "string": "concat('key', id % 7)", "date": "date_add(date'2024-01-01', cast(id % 7 as int))"}[kind]
        df = spark.range(2_000).selectExpr(f"{value} as key", "id as x")
        one = optimal_splitters(df, "key", 15)
        out = sorting.partition_sort(df, "key", one, 250)
        assert one.breadth == 0 and "Sort" not in plan_of(out) and plan_of(out).count("Exchange") == 1
        got = out.select("key", F.spark_partition_id().alias("t")).collect()
        keys = [r.key for r in sorted(got, key=lambda r: r.t)]
        assert keys == sorted(keys) and len(keys) == 2_000 and out.columns == df.columns


def test_row_samples(spark):
    """A heavy key of key-only rows has its share in every sample; the arithmetic holds for very many rows and large numbers."""
    df = spark.range(20_000).select(F.when(F.col("id") % 2 == 0, 7).otherwise(F.col("id")).alias("key")).cache()
    for seed in range(100):
        got = online.sample_expected(df, 630, 20_000, seed=seed).agg(F.count("*"), F.count_if(F.col("key") == 7)).first()
        assert 480 < got[0] < 780 and 0.4 * got[0] < got[1] < 0.6 * got[0]
    for big in (4_000_000_000, 10**12, 2**62):
        ids = spark.range(big, big + 50_000)
        assert 0 <= ids.select(online.integer_hash(F.col("id")).alias("h")).agg(F.min("h")).first()[0] < online.P
    assert online.wanted(511, "10k", 10**12) == 5110
    for number in (F.col("id"), None):  # of 10**12 rows, 50,000,000 would hold about a quarter of one: no more than a few come
        assert online.sample_expected(spark.range(10**11, 10**11 + 50_000_000), 5110, 10**12, number).count() < 10
    df.unpersist()


def test_beyond_the_drivers_limit(spark, monkeypatch):
    """Every search returns the same with at most ten keys on the driver at once as with all of them."""
    rng = random.Random(11)
    a = tables.literal(spark, [rng.choice([rng.randrange(400), 7, 7, rng.randrange(20)]) for _ in range(3_000)] + [None] * 5).cache()
    b = tables.literal(spark, [rng.choice([rng.randrange(500), 300, 301]) for _ in range(2_000)]).cache()
    from evencut.operators import baselines

    calls = {
        "optimal": lambda: optimal_splitters(a, "key", 9), "nulls": lambda: optimal_splitters(a, "key", 5, count_nulls=True), "greedy": lambda: search.greedy_splitters(a, "key", 9, 400), "tight": lambda: search.greedy_splitters(a, "key", 3, 20),
        "merge": lambda: ranges.range_splitters(a, "key", 7), "minmax": lambda: ranges.range_splitters(a, "key", 7, "minmax"), "minmax one": lambda: ranges.range_splitters(b, "key", 1, "minmax"),
        "levels": lambda: hierarchy.build(a, "key", 16)[0], "quantiles": lambda: quantile_splitters(a, "key", 9), "quantile ranges": lambda: baselines.quantile_ranges(a, "key", 9),
        "equi-depth": lambda: estimate.equi_depth(a, "key", 8), "compressed": lambda: estimate.compressed(a, "key", 8),
    }
    for cost in ("hash_join", "total", "product", "largest", "left_only"):
        calls[f"pair {cost}"] = lambda cost=cost: pair.optimal_pair_splitters(a, "key", b, "key", 6, cost)
    calls["pair greedy"] = lambda: pair.greedy_pair_splitters(a, "key", b, "key", 9, 900)
    calls["pair tight"] = lambda: pair.greedy_pair_splitters(a, "key", b, "key", 2, 30)
    want = {n: run() for n, run in calls.items()}
    assert want["tight"] is None and want["pair tight"] is None
    monkeypatch.setattr(search, "LOCAL_LIMIT", 10)
    monkeypatch.setattr(search, "MOST_ANCHORS", 64)
    monkeypatch.setattr(pair, "MOST_ANCHORS", 64)
    for name, run in calls.items():
        assert run() == want[name] or (name.startswith("pair") and run().keys == want[name].keys and run().costs == want[name].costs and run().bound == want[name].bound), name


def test_medians_without_a_whole_column(spark):
    rng = random.Random(5)
    rows = [(rng.randrange(50), rng.choice([1, 1, rng.randrange(9)])) for _ in range(700)]
    got = multidim.kd_split(spark.createDataFrame(rows, "x long, y long"), ["x", "y"], 2).groupBy("node").count().collect()
    cut = sorted(x for x, _ in rows)[349]
    want = {}
    for side in (0, 1):
        part = [(x, y) for x, y in rows if (x > cut) == side]
        m = sorted(y for _, y in part)[(len(part) - 1) // 2]
        for upper in (0, 1):
            n = sum((y > m) == upper for _, y in part)
            want |= {2 * (2 + side) + upper: n} if n else {}
    assert {r.node: r["count"] for r in got} == want


def test_maintained_counts_survive_a_restart(spark, tmp_path):
    from evencut.streaming import counts

    one = optimal_splitters(spark.createDataFrame([(i % 50,) for i in range(500)], "user long"), "user", 5)
    for i in range(3):
        spark.createDataFrame([(j % 60,) for j in range(100 + i)], "user long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        kept = counts.Maintained(one, "user")  # a new process knows the first set only
        kept.follow(tables.stream(spark, str(tmp_path / "in"), "user long"), str(tmp_path / "state")).awaitTermination()
        assert kept.splitters.n == 500 + sum(100 + j for j in range(i + 1)) and kept.splitters.keys == one.keys
        before = kept.splitters
        kept.batch(spark.createDataFrame([(1,)], "user long"), kept.last)
        assert kept.splitters == before


def test_other_sources_and_sinks(spark, sf, tmp_path):
    df = tables.load(spark, sf, "lineitem").select("l_partkey", "l_quantity")
    one = optimal_splitters(df, "l_partkey", 7)
    for kind in ("json", "orc"):
        df.write.format(kind).save(str(tmp_path / kind))
        assert optimal_splitters(tables.read(spark, str(tmp_path / kind), kind, "l_partkey long, l_quantity double" if kind == "json" else None), "l_partkey", 7) == one
    sums = cdf.key_cdf(df, "l_partkey")
    store.save_cdf(sums, str(tmp_path / "cdf"))
    back = spark.read.parquet(str(tmp_path / "cdf"))
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, sums.collect()))
    assert "PushedFilters: [IsNotNull(lo), LessThan(lo,100)]" in plan_of(back.filter("lo < 100"))
    store.write_bucketed(df, "l_partkey", one, "bucketed_lines", 4)
    try:
        counted = spark.table("bucketed_lines").groupBy("pid").count()
        assert "Exchange" not in plan_of(counted) and {r.pid: r["count"] for r in counted.collect()} == {p: c for p, c in enumerate(one.counts) if c}
    finally:
        spark.sql("drop table bucketed_lines")
    assert measures.alternative_bytes(1_000, 16, copies=2, joined_rows=10) == {"sorted_copies": 32_000, "index": 16_000, "stored_join": 320}


def test_one_exchange_a_side(spark):
    """Joins read and shuffle each side once, and place it by cost; aggregates need one shuffle."""
    a = spark.range(1000).selectExpr("id % 50 as key", "id as x")
    b = spark.range(600).selectExpr("id % 60 as key", "id as y")
    sizes = pair.optimal_pair_splitters(a, "key", b, "key", 7)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for how in ("inner", "left", "full", "left_semi"):
            assert plan_of(joining.split_join(a, b, "key", sizes, how)).count("Exchange") == 2
        one = optimal_splitters(a, "key", 7)
        assert plan_of(aggregate.split_aggregate(a, "key", one, {"n": F.count("*")})).count("Exchange") == 1
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    plan = joining.join_plan(sizes, 8)
    share = -(-sum(sizes.costs) // 8)
    assert max(plan.loads) <= share + max(plan.costs) and sum(len(x) for x in plan.tasks) >= 15
