"""All registered queries of the splitter engine, each next to the DuckDB text that must return the same rows."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import distributions as dist
from ..functions import table_functions
from ..model import PairSplitters, SplitterSet
from ..operators import aggregate, assign, baselines, bounds, cdf, costs, estimate, hierarchy, joining, layout, maintain, measures, multidim, online, pair, prune, ranges, search, sorting
from ..sources import store, tables
from ..streaming import counts as stream_counts
from . import sqltext as t

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def rows(spark: SparkSession, data: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(data, schema)


def folder(spark: SparkSession) -> str:
    """A folder in the shared checkpoint directory. Without one, a local session takes a temporary folder; on a cluster that is an error."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return os.path.join(base or tempfile.gettempdir(), f"evencut-{uuid.uuid4().hex}")


class Column_:
    """A key column of a table, as Spark and as DuckDB text."""

    def __init__(self, table: str, spark: str, duck: str | None = None):
        self.table, self.expr, self.duck = table, spark, duck or spark

    def frame(self, spark: SparkSession, sf: str) -> DataFrame:
        return tables.load(spark, sf, self.table).select(F.expr(self.expr).alias("key"))

    @property
    def source(self) -> str:
        return f"SELECT {self.duck} AS key FROM {self.table}"

    def best(self, spark: SparkSession, sf: str, k: int, **more) -> SplitterSet:
        return search.optimal_splitters(self.frame(spark, sf), "key", k, **more)


LINE = "(l_orderkey * 8 + l_linenumber)"
COLUMNS = {
    "partkey": Column_("lineitem", "l_partkey"), "suppkey": Column_("lineitem", "l_suppkey"), "orderkey": Column_("lineitem", "l_orderkey"), "quantity": Column_("lineitem", "l_quantity"),
    "shipdate": Column_("lineitem", "l_shipdate"), "extendedprice": Column_("lineitem", "l_extendedprice"), "totalprice": Column_("orders", "o_totalprice"), "brand": Column_("part", "p_brand"),
    "priority": Column_("orders", "o_orderpriority"), "ts": Column_("events", "ts"), "value": Column_("events", "value"), "nchars": Column_("documents", "n_chars"), "url": Column_("pages", "url"),
    "returnflag": Column_("lineitem", "l_returnflag"), "linenumber": Column_("lineitem", "l_linenumber"), "discount": Column_("lineitem", "l_discount"), "lang": Column_("documents", "lang"),
    "role": Column_("conversations", "role"), "quality": Column_("labels", "quality"), "turn": Column_("conversations", "turn"), "embedding_label": Column_("embeddings", "label"),
    "custkey": Column_("orders", "o_custkey"), "user": Column_("events", "user_id"), "order_unique": Column_("orders", "o_orderkey"),
    "w1": Column_("lineitem", "l_partkey % 1000"), "w2": Column_("orders", "o_orderkey"), "w3": Column_("lineitem", dist.heavy_hitter("(l_orderkey * 7 + l_linenumber)", "l_partkey")),
    "w4": Column_("orders", dist.sequential("o_orderkey", 1000)), "w5": Column_("orders", *(dist.zipf("o_orderkey", 1024, d) for d in (dist.SPARK, dist.DUCKDB))),
    "w6": Column_("orders", *(dist.self_similar("o_orderkey", 10, d) for d in (dist.SPARK, dist.DUCKDB))), "w7": Column_("events", *(dist.moving_cluster("event_id", 1024, 10_000, 64, d) for d in (dist.SPARK, dist.DUCKDB))),
    "mod32": Column_("orders", "o_orderkey % 32"), "mod30": Column_("orders", "o_orderkey % 30"),
}
EXAMPLE = [1, 1, 1, 2, 2, 2, 2, 2, 2, 2, 4, 5, 6, 7, 8]
EXAMPLE_SQL = f"SELECT unnest({EXAMPLE})::BIGINT AS key"
C = COLUMNS

# --- running sums ---------------------------------------------------------------------------------------------------

add("freq_partkey", lambda s, sf: cdf.key_frequencies(C["partkey"].frame(s, sf), "key"), "SELECT l_partkey AS key, count(*)::BIGINT AS cnt FROM lineitem GROUP BY 1")
_CDF = "SELECT key, cnt, (sum(cnt) OVER (ORDER BY key) - cnt)::BIGINT AS lo, (sum(cnt) OVER (ORDER BY key))::BIGINT AS hi FROM (SELECT key, count(*)::BIGINT AS cnt FROM ({0}) WHERE key IS NOT NULL GROUP BY key)"
for _c in ("partkey", "shipdate", "brand", "w5", "value"):
    add(f"cdf_{_c}", lambda s, sf, c=C[_c]: cdf.key_cdf(c.frame(s, sf), "key"), _CDF.format(C[_c].source))
add(
    "cdf_struct",
    lambda s, sf: cdf.key_cdf(tables.load(s, sf, "lineitem"), F.struct("l_returnflag", "l_linenumber")).select("key.l_returnflag", "key.l_linenumber", "cnt", "lo", "hi"),
    "SELECT l_returnflag, l_linenumber, cnt, (sum(cnt) OVER (ORDER BY l_returnflag, l_linenumber) - cnt)::BIGINT AS lo, (sum(cnt) OVER (ORDER BY l_returnflag, l_linenumber))::BIGINT AS hi FROM (SELECT l_returnflag, l_linenumber, count(*)::BIGINT AS cnt FROM lineitem GROUP BY ALL)",
)

# --- search -----------------------------------------------------------------------------------------------------------

for _c in [c for c in C if c not in ("mod32", "mod30", "user")]:
    add(f"splitters_{_c}", lambda s, sf, c=C[_c]: c.best(s, sf, 7).splitter_rows(s), t.splitters(C[_c].source, 7))
for _c in ("returnflag", "linenumber", "partkey"):
    add(f"splitters_floor1_{_c}", lambda s, sf, c=C[_c]: c.best(s, sf, 7, min_bound=1).splitter_rows(s), t.splitters(C[_c].source, 7, 1))
for _c, _k in (("w1", 63), ("w5", 63), ("w6", 63), ("w7", 63), ("w3", 31), ("partkey", 0), ("partkey", 1)):
    add(f"splitters_{_c}_k{_k}", lambda s, sf, c=C[_c], k=_k: c.best(s, sf, k).splitter_rows(s), t.splitters(C[_c].source, _k))


def _greedy_bound(s, sf):
    """The walk's splitters; no row if 7 do not keep the bound."""
    df = C["partkey"].frame(s, sf)
    found = search.greedy_splitters(df, "key", 7, 8000)
    return (found or SplitterSet((), (), 8000, 7, 0, df.schema["key"].dataType)).splitter_rows(s)


add("greedy_bound_partkey", _greedy_bound, t.splitters(C["partkey"].source, 7, bound=8000))


def _greedy_verdicts(s, sf):
    df = C["partkey"].frame(s, sf)
    return rows(s, [(b, search.greedy_splitters(df, "key", 7, b) is not None) for b in (6000, 7000, 8000)], "bound long, feasible boolean")


add("greedy_bound_infeasible", _greedy_verdicts, " UNION ALL ".join(f"(WITH RECURSIVE {t.chosen(C['partkey'].source, 7, bound=b)} SELECT {b}::BIGINT AS bound, b IS NOT NULL AS feasible FROM s_best)" for b in (6000, 7000, 8000)))
add("example_three_splitters", lambda s, sf: search.optimal_splitters(tables.literal(s, EXAMPLE), "key", 3).partition_rows(s), t.with_parts(EXAMPLE_SQL, 3, "SELECT * FROM s_p"))
_NESTS = "SELECT unnest(range(1, 7))::BIGINT AS key"
add("non_nesting", lambda s, sf: rows(s, [(k, key) for k in (1, 2, 3) for key in search.optimal_splitters(tables.numbers(s, 6, key="i + 1"), "key", k).keys], "k int, key long"), " UNION ALL ".join(f"(WITH RECURSIVE {t.chosen(_NESTS, k)} SELECT {k} AS k, key FROM s)" for k in (1, 2, 3)))
add("uniform_32_vs_30", lambda s, sf: rows(s, [(d, C[f"mod{d}"].best(s, sf, 7).bound) for d in (32, 30)], "d int, bound long"), " UNION ALL ".join(f"(WITH RECURSIVE {t.chosen(C[f'mod{d}'].source, 7)} SELECT DISTINCT {d} AS d, bound FROM s)" for d in (32, 30)))
add("filtered_splitters", lambda s, sf: multidim.partition_filtered(tables.load(s, sf, "lineitem"), "l_partkey", F.col("l_returnflag") == "A", 7).splitter_rows(s), t.splitters("SELECT l_partkey AS key FROM lineitem WHERE l_returnflag = 'A'", 7))
add("composite_key", lambda s, sf: search.optimal_splitters(tables.load(s, sf, "lineitem"), F.struct("l_returnflag", "l_linenumber"), 5).splitter_rows(s).select("ordinal", "key.l_returnflag", "key.l_linenumber", "open_cnt", "eq_cnt", "bound"), f"WITH RECURSIVE {t.chosen('SELECT {a: l_returnflag, b: l_linenumber} AS key FROM lineitem', 5)} SELECT ordinal, key.a AS l_returnflag, key.b AS l_linenumber, open_cnt, eq_cnt, bound FROM s")
add("refine_equals_local", lambda s, sf: search.refine_column(C["orderkey"].frame(s, sf), "key", 7, budget=300)[0].splitter_rows(s), t.splitters(C["orderkey"].source, 7))
add("refine_w5", lambda s, sf: search.refine_column(C["w5"].frame(s, sf), "key", 15, budget=100)[0].splitter_rows(s), t.splitters(C["w5"].source, 15))


def _certified(s, sf):
    one, low, high = search.certified(cdf.key_cdf(C["orderkey"].frame(s, sf), "key"), 7, 1000)
    best = C["orderkey"].best(s, sf, 7).bound
    return rows(s, [(best, low <= best <= high, one.breadth <= high)], "optimum long, bracketed boolean, kept boolean")


add("certified_bracket", _certified, f"WITH RECURSIVE {t.chosen(C['orderkey'].source, 7)} SELECT DISTINCT bound AS optimum, true AS bracketed, true AS kept FROM s")

# --- bounds and measures ------------------------------------------------------------------------------------------------

_SOME = ("partkey", "quantity", "w3", "w5", "value")
_each = lambda tail, k=7, cols=_SOME: " UNION ALL ".join(f"({t.with_parts(C[c].source, k, tail.format(c=c, k=k))})" for c in cols)


def _over(make, schema, cols=_SOME, k=7):
    return lambda s, sf: rows(s, [(c, *make(C[c].best(s, sf, k))) for c in cols], f"col string, {schema}")


add("guarantee_check", _over(lambda x: (x.n, bounds.guarantee(x.n, x.k), x.breadth, x.breadth <= bounds.guarantee(x.n, x.k)), "n long, guarantee long, breadth long, held boolean"),
    _each("SELECT '{c}' AS col, sum(cnt)::BIGINT AS n, (sum(cnt) // ({k} + 1))::BIGINT AS guarantee, max(cnt) FILTER (pid % 2 = 0) AS breadth, max(cnt) FILTER (pid % 2 = 0) <= sum(cnt) // ({k} + 1) AS held FROM s_p"))
add("breadth_all_columns", _over(lambda x: (measures.breadth(x),), "breadth long", tuple(c for c in C if c != "user")), _each("SELECT '{c}' AS col, max(cnt) FILTER (pid % 2 = 0) AS breadth FROM s_p", cols=tuple(c for c in C if c != "user")))
add("empty_parts", _over(lambda x: (measures.empty_open_parts(x),), "empty long", ("w5", "w6"), 63), _each("SELECT '{c}' AS col, count(*) FILTER (pid % 2 = 0 AND cnt = 0) AS empty FROM s_p", 63, ("w5", "w6")))
add("equality_mass", _over(lambda x: (sum(x.counts[1::2]), measures.equality_mass(x)), "eq_rows long, mass double"), _each("SELECT '{c}' AS col, sum(cnt) FILTER (pid % 2 = 1)::BIGINT AS eq_rows, (sum(cnt) FILTER (pid % 2 = 1))::DOUBLE / sum(cnt)::DOUBLE AS mass FROM s_p"))
add("largest_equal_over_bound", _over(lambda x: (max(x.counts[1::2]), x.bound, measures.largest_equal_over_bound(x)), "largest long, bound long, ratio double", ("w5", "w6", "w3"), 31),
    _each("SELECT '{c}' AS col, max(cnt) FILTER (pid % 2 = 1) AS largest, (SELECT max(bound) FROM s) AS bound, (max(cnt) FILTER (pid % 2 = 1))::DOUBLE / (SELECT max(bound) FROM s) AS ratio FROM s_p", 31, ("w5", "w6", "w3")))
add("tightness", _over(lambda x: (x.bound, int(measures.tightness(x)["guarantee"]), measures.tightness(x)["of_guarantee"], measures.tightness(x)["evenness"]), "bound long, guarantee long, of_guarantee double, evenness double"),
    _each("SELECT '{c}' AS col, b AS bound, n // ({k} + 1) AS guarantee, b::DOUBLE / (n // ({k} + 1))::DOUBLE AS of_guarantee, n::DOUBLE / (({k} + 1) * b)::DOUBLE AS evenness FROM s_best, s_t"))
add("forced_keys_w3", lambda s, sf: bounds.forced_keys(cdf.key_frequencies(C["w3"].frame(s, sf), "key"), 7), f"SELECT key, cnt FROM (SELECT key, count(*)::BIGINT AS cnt FROM ({C['w3'].source}) GROUP BY key) WHERE cnt >= (SELECT (count(*) + 6) // 7 FROM lineitem)")
add("counts_partkey", lambda s, sf: C["partkey"].best(s, sf, 7).partition_rows(s), t.with_parts(C["partkey"].source, 7, "SELECT * FROM s_p"))
add("offsets_shipdate", lambda s, sf: C["shipdate"].best(s, sf, 7).partition_rows(s).select("pid", "upper", "offset"), t.with_parts(C["shipdate"].source, 7, 'SELECT pid, upper, "offset" FROM s_p'))
add("size_profile_w5", lambda s, sf: measures.size_profile(s, C["w5"].best(s, sf, 63)), t.with_parts(C["w5"].source, 63, "SELECT (row_number() OVER (ORDER BY cnt DESC, pid))::INT AS rank, kind, cnt, (SELECT max(bound) FROM s) AS bound FROM s_p"))
add("size_profile_uniform", lambda s, sf: measures.size_profile(s, C["mod32"].best(s, sf, 7)), t.with_parts(C["mod32"].source, 7, "SELECT (row_number() OVER (ORDER BY cnt DESC, pid))::INT AS rank, kind, cnt, (SELECT max(bound) FROM s) AS bound FROM s_p"))
add("keys_per_part", lambda s, sf: measures.keys_per_part(C["mod32"].frame(s, sf), "key", C["mod32"].best(s, sf, 7)), f"WITH RECURSIVE {t.chosen(C['mod32'].source, 7)} SELECT {t.pid('key')} AS pid, count(*) AS n_keys, sum(cnt)::BIGINT AS cnt FROM s_f, s_a GROUP BY ALL HAVING {t.pid('any_value(key)').replace('s_a.keys', 'any_value(s_a.keys)')} % 2 = 0")
add("space_overhead", lambda s, sf: rows(s, [(k, measures.structure_bytes(k)) for k in (1, 127, 255, 511, 1023)], "k int, bytes long"), "SELECT k, (16 * k + 4)::BIGINT AS bytes FROM (VALUES (1), (127), (255), (511), (1023)) v(k)")
_EFFORT_K = (1, 3, 7, 15, 31, 63)
add("alternative_bytes", lambda s, sf: rows(s, [(x["sorted_copies"], x["index"], x["stored_join"]) for x in [measures.alternative_bytes(C["partkey"].frame(s, sf).count(), 16, copies=2, joined_rows=tables.load(s, sf, "lineitem").join(tables.load(s, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).count())]], "sorted_copies long, index long, stored_join long"),
    'SELECT (count(*) * 32)::BIGINT AS sorted_copies, (count(*) * 16)::BIGINT AS "index", ((SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey) * 32)::BIGINT AS stored_join FROM lineitem')
add("search_effort", lambda s, sf: _effort(s, sf), " UNION ALL ".join(f"(WITH RECURSIVE {t.chosen(C['w5'].source, k)} SELECT {k} AS k, max(bound) AS bound, true AS probes_linear, true AS walks_logarithmic FROM s)" for k in _EFFORT_K))


def _effort(s, sf):
    """Bounds by k, and whether a walk has at most k probes and the walks grow no faster than the digits of the number of rows."""
    out = []
    ranks, _ = search.local_keys(cdf.key_frequencies(C["w5"].frame(s, sf), "key"))
    for k in _EFFORT_K:
        before = (ranks.effort.walks, ranks.effort.probes)
        bound, _ = search.optimum(ranks, k)
        walks, probes = ranks.effort.walks - before[0], ranks.effort.probes - before[1]
        out.append((k, bound, 0 < probes <= k * walks, walks <= 64 * (2 + ranks.n.bit_length() // 6)))
    return rows(s, out, "k int, bound long, probes_linear boolean, walks_logarithmic boolean")


# --- assignment -----------------------------------------------------------------------------------------------------------

for _c in ("partkey", "quantity", "brand", "shipdate", "w3"):
    add(f"partition_id_{_c}", lambda s, sf, c=C[_c]: c.frame(s, sf).groupBy(assign.partition_id(F.col("key"), c.best(s, sf, 7)).alias("pid")).agg(F.count("*").alias("cnt"), F.min("key").alias("least"), F.max("key").alias("most")), f"WITH RECURSIVE {t.chosen(C[_c].source, 7)} SELECT {t.pid('key')} AS pid, count(*) AS cnt, min(key) AS least, max(key) AS most FROM s_src, s_a GROUP BY ALL")
for _m in ("hof", "case", "arrow", "linear"):
    add(f"partition_id_{_m}", lambda s, sf, m=_m: C["partkey"].frame(s, sf).groupBy(assign.partition_id(F.col("key"), C["partkey"].best(s, sf, 7), m).alias("pid")).agg(F.count("*").alias("cnt")), f"WITH RECURSIVE {t.chosen(C['partkey'].source, 7)} SELECT {t.pid('key')} AS pid, count(*) AS cnt FROM s_src, s_a GROUP BY ALL")


def _struct_ids(s, sf):
    key = F.struct("l_returnflag", "l_linenumber")
    df = tables.load(s, sf, "lineitem").select("l_returnflag", "l_linenumber")
    return df.groupBy(assign.partition_id(key, search.optimal_splitters(df, key, 5)).alias("pid")).agg(F.count("*").alias("cnt"))


_STRUCT = "SELECT {a: l_returnflag, b: l_linenumber} AS key FROM lineitem"
add("partition_id_struct", _struct_ids, f"WITH RECURSIVE {t.chosen(_STRUCT, 5)} SELECT {t.pid('key')} AS pid, count(*) AS cnt FROM s_src, s_a GROUP BY ALL")
add("asof_splitter", lambda s, sf: joining.as_of_splitter(C["ts"].frame(s, sf), "key", C["ts"].best(s, sf, 7)).groupBy("as_of").agg(F.count("*").alias("cnt")), f"WITH RECURSIVE {t.chosen(C['ts'].source, 7)}, d AS (SELECT key FROM s_src) SELECT s.key AS as_of, count(*) AS cnt FROM d ASOF LEFT JOIN s ON d.key >= s.key GROUP BY 1")
add("sql_part_id", lambda s, sf: _sql_part_id(s, sf), SQL["partition_id_case"])


def _sql_part_id(s, sf):
    table_functions.create_part_id(s, "part_of_partkey", C["partkey"].best(s, sf, 7))
    C["partkey"].frame(s, sf).createOrReplaceTempView("partkeys")
    return s.sql("select part_of_partkey(key) as pid, count(*) as cnt from partkeys group by 1")


def _udtf(s, sf):
    table_functions.register(s)
    cdf.key_frequencies(C["partkey"].frame(s, sf), "key").createOrReplaceTempView("partkey_frequencies")
    return s.sql("select * from splitters(table(select * from partkey_frequencies) with single partition, 7)")


add("udtf_splitters", _udtf, t.splitters(C["partkey"].source, 7))


def _recursive(s, sf):
    tables.load(s, sf, "orders").createOrReplaceTempView("orders_rows")
    return s.sql(table_functions.greedy_in_sql("orders_rows", "o_custkey", 2000, 7))


add("recursive_cte_greedy", _recursive, f"WITH RECURSIVE {t.chosen(C['custkey'].source, 7, bound=2000)} SELECT ordinal, key, open_cnt, eq_cnt FROM s")

# --- layout and sorting ----------------------------------------------------------------------------------------------------


def _in_order(df: DataFrame) -> DataFrame:
    """(rank, key) by task and place in the task: what a writer of ordered files would see."""
    placed = df.select("key", F.spark_partition_id().alias("task"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("place"))
    sizes = sorted((r["task"], r["count"]) for r in placed.groupBy("task").count().collect())  # one number a task
    starts, at = {}, 0
    for task, n in sizes:
        starts[task] = at
        at += n
    offset = F.coalesce(*[F.when(F.col("task") == k, F.lit(v)) for k, v in starts.items()], F.lit(0)) if starts else F.lit(0)
    return placed.select((F.col("place") + offset + 1).cast("long").alias("rank"), "key")


_RANKED = "SELECT row_number() OVER (ORDER BY key) AS rank, key FROM ({0})"
for _c in ("w1", "w3", "w4", "w5", "w6", "w7", "order_unique"):
    add(f"partition_sort_{_c}", lambda s, sf, c=C[_c]: _in_order(sorting.partition_sort(c.frame(s, sf), "key", c.best(s, sf, 7))), _RANKED.format(C[_c].source))
add("full_sort", lambda s, sf: _in_order(baselines.full_sort(C["w5"].frame(s, sf), "key")), _RANKED.format(C["w5"].source))
add("sample_sort", lambda s, sf: _in_order(baselines.sample_sort(C["w5"].frame(s, sf), "key", 7)), _RANKED.format(C["w5"].source))
add("partition_counts", lambda s, sf: layout.partition(C["w3"].frame(s, sf), "key", C["w3"].best(s, sf, 7)).groupBy("pid").agg(F.count("*").alias("cnt")), t.with_parts(C["w3"].source, 7, "SELECT pid, cnt FROM s_n"))


def _slots(s, sf):
    one = C["w3"].best(s, sf, 7)
    plan = layout.even_slots(one, 15)
    return rows(s, [(p, c, *plan.span(p)) for p, c in enumerate(one.counts)], "pid int, cnt long, first_slot int, last_slot int")


_SLOT_WIDTH = "((SELECT count(*) FROM s_src WHERE key IS NOT NULL) + 14) // 15"
add("slots_plan", _slots, t.with_parts(C["w3"].source, 7, f"""SELECT pid, cnt, least(14, (CASE WHEN pid % 2 = 1 THEN "offset" ELSE "offset" + cnt // 2 END) // ({_SLOT_WIDTH}))::INT AS first_slot,
 least(14, (CASE WHEN pid % 2 = 1 THEN "offset" + greatest(cnt, 1) - 1 ELSE "offset" + cnt // 2 END) // ({_SLOT_WIDTH}))::INT AS last_slot FROM s_p"""))  # fmt: skip


def _slot_sizes(s, sf):
    """Fullest slot over the mean with keys alone in the rows, half of them one key: equal rows are dealt as evenly as others."""
    df = C["w3"].frame(s, sf)
    placed = layout.partition(df, "key", C["w3"].best(s, sf, 63), target_rows=max(1, df.count() // 12))
    return placed.groupBy(F.spark_partition_id().alias("slot")).count().agg(F.sum("count").cast("long").alias("rows"), (F.max("count") <= 1.3 * F.avg("count")).alias("even"))


add("slot_evenness", _slot_sizes, "SELECT count(*) AS rows, true AS even FROM lineitem")
_INT_HASH = f"((key % {online.P}) * {online.MULTIPLIER}) % {online.P}"
add("hash_with_heavy_sizes", lambda s, sf: layout.hash_with_heavy(C["w3"].frame(s, sf), "key", C["w3"].best(s, sf, 7), 8, online.integer_hash(F.col("key"))).groupBy("bucket").agg(F.count("*").alias("cnt")), f"WITH RECURSIVE {t.chosen(C['w3'].source, 7)} SELECT (CASE WHEN pid % 2 = 1 THEN 8 + (pid - 1) // 2 ELSE {_INT_HASH} % 8 END)::INT AS bucket, count(*) AS cnt FROM (SELECT key, {t.pid('key')} AS pid FROM s_src, s_a) GROUP BY 1")
add("global_rank", lambda s, sf: sorting.global_rank(C["w3"].frame(s, sf), "key", C["w3"].best(s, sf, 7)).groupBy("key", "rank").agg(F.count("*").alias("cnt")), f"SELECT key, rank, count(*) AS cnt FROM (SELECT key, rank() OVER (ORDER BY key) AS rank FROM ({C['w3'].source})) GROUP BY ALL")
add("top_k", lambda s, sf: sorting.top_k(C["extendedprice"].frame(s, sf), "key", C["extendedprice"].best(s, sf, 7), 100).select("key"), f"SELECT key FROM ({C['extendedprice'].source}) ORDER BY key DESC LIMIT 100")
add("bottom_k", lambda s, sf: sorting.bottom_k(C["shipdate"].frame(s, sf), "key", C["shipdate"].best(s, sf, 7), 100).select("key"), f"SELECT key FROM ({C['shipdate'].source}) ORDER BY key LIMIT 100")
add("page", lambda s, sf: sorting.page(C["totalprice"].frame(s, sf), "key", C["totalprice"].best(s, sf, 7), 5000, 200).select("key"), f"SELECT key FROM ({C['totalprice'].source}) ORDER BY key LIMIT 200 OFFSET 5000")


def _quantiles_exact(s, sf):
    df = C["totalprice"].frame(s, sf)
    one = C["totalprice"].best(s, sf, 7)
    return rows(s, [(q, sorting.exact_quantile(df, "key", one, q / 100)) for q in (1, 25, 50, 75, 99)], "percent int, key double")


add("exact_quantile", _quantiles_exact, f"SELECT q AS percent, key FROM (SELECT row_number() OVER (ORDER BY key) AS r, count(*) OVER () AS n, key FROM ({C['totalprice'].source})), (VALUES (1), (25), (50), (75), (99)) v(q) WHERE r = (q * n + 99) // 100")
#: Spark draws its ranges from a sample, so only their number and sum are the same each time; equal keys are never parted, so one task has all of the heavy key.
add("native_range_sizes", lambda s, sf: baselines.native_range_sizes(C["w3"].frame(s, sf), "key", 15).agg(F.sum("cnt").alias("rows"), (F.count("*") <= 15).alias("as_asked"), F.max(F.col("cnt") * 2 > s.read.parquet(f"{sf}/lineitem.parquet").count() * 0.9).alias("one_is_full")),
    f"SELECT count(*)::BIGINT AS rows, true AS as_asked, count(*) FILTER (key = (SELECT mode(key) FROM ({C['w3'].source}))) * 2 > count(*) * 0.9 AS one_is_full FROM ({C['w3'].source})")
add("hash_sizes", lambda s, sf: baselines.hash_sizes(C["w3"].frame(s, sf), "key", 15, online.integer_hash(F.col("key"))), f"SELECT ({_INT_HASH} % 15)::INT AS bucket, count(*) AS cnt FROM ({C['w3'].source}) GROUP BY 1")
for _c in ("w3", "shipdate", "value"):
    add(f"key_ranks_{_c}", lambda s, sf, c=C[_c]: sorting.key_ranks(c.frame(s, sf), "key", 7), f"""SELECT key, count(*) AS cnt, any_value(r) AS rank, any_value(d) AS dense_rank, any_value(p) AS percent_rank, any_value(c) AS cume_dist, min(t)::INT AS first_tile, max(t)::INT AS last_tile FROM (
 SELECT key, rank() OVER w AS r, dense_rank() OVER w AS d, percent_rank() OVER w AS p, cume_dist() OVER w AS c, ntile(7) OVER w AS t FROM ({C[_c].source}) WHERE key IS NOT NULL WINDOW w AS (ORDER BY key)) GROUP BY key""")

# --- ranges without equality ------------------------------------------------------------------------------------------------

_QUANT = "WITH d AS (SELECT row_number() OVER (ORDER BY key) AS r, count(*) OVER () AS n, key FROM ({0})) SELECT i::INT AS ordinal, key FROM d, range(1, {1} + 1) x(i) WHERE r = (i * n + {1}) // ({1} + 1)"
for _c in ("partkey", "w3", "w5"):
    add(f"quantiles_{_c}", lambda s, sf, c=C[_c]: rows(s, [(i + 1, k) for i, k in enumerate(baselines.quantile_splitters(c.frame(s, sf), "key", 7))], "ordinal int, key long"), _QUANT.format(C[_c].source, 7))
add("quantiles_dedup", lambda s, sf: rows(s, [(k,) for k in baselines.quantile_splitters(C["w3"].frame(s, sf), "key", 7, dedup=True)], "key long"), f"SELECT DISTINCT key FROM ({_QUANT.format(C['w3'].source, 7)})")


def _approx_errors(s, sf, sketch=False):
    """Whether each approximate quantile is within three hundredths of the rows of its rank."""
    df = C["w1"].frame(s, sf)
    found = baselines.quantile_splitters(df, "key", 7, approx=not sketch, sketch=sketch)
    below = df.agg(F.count("*").alias("n"), *[F.count_if(F.col("key") < k).alias(f"lo{i}") for i, k in enumerate(found)], *[F.count_if(F.col("key") <= k).alias(f"hi{i}") for i, k in enumerate(found)]).first()
    n = below["n"]
    return rows(s, [(i + 1, -(-(i + 1) * n // 8), below[f"lo{i}"] - 3 * n // 100 <= (i + 1) * n / 8 <= below[f"hi{i}"] + 3 * n // 100) for i in range(len(found))], "ordinal int, rank long, near boolean")


add("quantiles_sketch", lambda s, sf: _approx_errors(s, sf, sketch=True), "SELECT i::INT AS ordinal, (i * (SELECT count(*) FROM lineitem) + 7) // 8 AS rank, true AS near FROM range(1, 8) x(i)")
add("quantiles_approx", _approx_errors, "SELECT i::INT AS ordinal, (i * (SELECT count(*) FROM lineitem) + 7) // 8 AS rank, true AS near FROM range(1, 8) x(i)")


def _range_rows(s, one: ranges.RangeSet) -> DataFrame:
    return rows(s, [(i, one.keys[i] if i < len(one.keys) else None, c) for i, c in enumerate(one.counts)], "range_no int, upper long, cnt long")


_MERGED = "SELECT (pid // 2)::INT AS range_no, max(upper) FILTER (pid % 2 = 0) AS upper, sum(cnt)::BIGINT AS cnt FROM s_p GROUP BY 1"
for _c in ("w3", "w5"):
    add(f"range_splitters_merge_{_c}", lambda s, sf, c=C[_c]: _range_rows(s, ranges.range_splitters(c.frame(s, sf), "key", 7)), t.with_parts(C[_c].source, 7, _MERGED))
add("range_example_merge", lambda s, sf: _range_rows(s, ranges.range_splitters(tables.literal(s, EXAMPLE), "key", 3)), t.with_parts(EXAMPLE_SQL, 3, _MERGED))


def _minmax_sql(source: str, k: int) -> str:
    return f"""WITH RECURSIVE f AS (SELECT key, count(*)::BIGINT AS cnt FROM ({source}) GROUP BY key),
c AS MATERIALIZED (SELECT key, (sum(cnt) OVER (ORDER BY key))::BIGINT AS hi FROM f), n AS (SELECT max(hi) AS n FROM c),
b AS (SELECT unnest(range((n + {k}) // ({k} + 1), n + 1)) AS b FROM n),
w AS (SELECT b, 0 AS step, 0::BIGINT AS start FROM b
  UNION ALL SELECT w.b, w.step + 1, max(c.hi) FROM w, n, c WHERE w.step <= {k} AND n.n - w.start > w.b AND c.hi > w.start AND c.hi <= w.start + w.b GROUP BY w.b, w.step),
e AS (SELECT b, max(step) AS steps, max(start) AS start FROM w GROUP BY b), best AS (SELECT min(b) AS b FROM e, n WHERE n - start <= b AND steps <= {k}),
o AS (SELECT w.start AS hi FROM w JOIN best USING (b) WHERE step > 0 UNION ALL SELECT n FROM n)
SELECT (row_number() OVER (ORDER BY o.hi) - 1)::INT AS range_no, CASE WHEN o.hi < n THEN c.key END AS upper, (o.hi - coalesce(lag(o.hi) OVER (ORDER BY o.hi), 0))::BIGINT AS cnt FROM o, n LEFT JOIN c ON c.hi = o.hi"""


add("range_splitters_minmax", lambda s, sf: _range_rows(s, ranges.range_splitters(C["w4"].frame(s, sf), "key", 3, mode="minmax")), _minmax_sql(C["w4"].source, 3))
add("range_example_minmax", lambda s, sf: _range_rows(s, ranges.range_splitters(tables.literal(s, EXAMPLE), "key", 3, mode="minmax")), _minmax_sql(EXAMPLE_SQL, 3))


def _range_contest(s, sf):
    out = []
    for name, df, k in (("example", tables.literal(s, EXAMPLE), 3), ("w3", C["w3"].frame(s, sf), 15), ("w5", C["w5"].frame(s, sf), 15)):
        ours, quant = ranges.range_splitters(df, "key", k), baselines.quantile_ranges(df, "key", k)
        out.append((name, len(ours.keys), len(quant.keys), ours.largest, quant.largest))
    return rows(s, out, "input string, ours_unique int, quantile_unique int, ours_largest long, quantile_largest long")


def _contest_sql(name: str, source: str, k: int) -> str:
    return f"""(WITH RECURSIVE {t.chosen(source, k)}, {t.parts()}, o AS ({_MERGED}), q AS (SELECT DISTINCT key FROM ({_QUANT.format(source, k)})),
qr AS (SELECT (SELECT count(*) FROM q WHERE q.key < s_src.key) AS r, count(*) AS cnt FROM s_src GROUP BY 1)
SELECT '{name}' AS input, (SELECT count(*) FROM s)::INT AS ours_unique, (SELECT count(*) FROM q)::INT AS quantile_unique, (SELECT max(cnt) FROM o) AS ours_largest, (SELECT max(cnt) FROM qr) AS quantile_largest)"""


add("range_vs_quantile_max", _range_contest, " UNION ALL ".join(_contest_sql(*x) for x in (("example", EXAMPLE_SQL, 3), ("w3", C["w3"].source, 15), ("w5", C["w5"].source, 15))))

# --- aggregation ---------------------------------------------------------------------------------------------------------------


def _w3_lines(s, sf):
    return tables.load(s, sf, "lineitem").withColumn("key", F.expr(C["w3"].expr))


_W3_LINES = f"SELECT *, {C['w3'].duck} AS key FROM lineitem"
#: Aggregates are built when a query runs: a session need not exist when this module is imported.
_AGGS = {
    "sum": (lambda: {"total": F.sum("l_linenumber"), "cnt": F.count("*")}, "sum(l_linenumber)::BIGINT AS total, count(*) AS cnt"), "avg": (lambda: {"mean": F.avg("l_linenumber"), "least": F.min("l_shipdate")}, "avg(l_linenumber) AS mean, min(l_shipdate) AS least"),
    "distinct": (lambda: {"flags": F.countDistinct("l_returnflag", "l_linestatus"), "most": F.max("l_extendedprice")}, "count(DISTINCT (l_returnflag, l_linestatus)) AS flags, max(l_extendedprice) AS most"),
}
for _n, (_a, _q) in _AGGS.items():
    add(f"split_agg_{_n}", lambda s, sf, a=_a: aggregate.split_aggregate(_w3_lines(s, sf), "key", C["w3"].best(s, sf, 7), a(), by_part=True), f"SELECT key, {_q} FROM ({_W3_LINES}) GROUP BY key")
    add(f"grouped_agg_{_n}", lambda s, sf, a=_a: baselines.grouped_aggregate(_w3_lines(s, sf), "key", a()), f"SELECT key, {_q} FROM ({_W3_LINES}) GROUP BY key")
_PARTED = f"WITH RECURSIVE {t.chosen(C['w3'].source, 7)}, d AS (SELECT {t.pid('key')} AS pid FROM s_src, s_a), e AS (SELECT pid, CASE WHEN pid % 2 = 1 THEN 'eq' ELSE 'open' END AS kind FROM d)"
add("rollup_kind_pid", lambda s, sf: aggregate.by_part(C["w3"].frame(s, sf), "key", C["w3"].best(s, sf, 7)).rollup("kind", "pid").agg(F.count("*").alias("cnt")), f"{_PARTED} SELECT kind, pid, count(*) AS cnt FROM e GROUP BY ROLLUP (kind, pid)")


def _grouping_sets(s, sf):
    aggregate.by_part(C["w3"].frame(s, sf), "key", C["w3"].best(s, sf, 7)).createOrReplaceTempView("parted_w3")
    return s.sql("select kind, pid, count(*) as cnt from parted_w3 group by grouping sets ((kind), (pid))")


add("grouping_sets", _grouping_sets, f"{_PARTED} SELECT kind, pid, count(*) AS cnt FROM e GROUP BY GROUPING SETS ((kind), (pid))")


def _breadth_udaf(s, sf):
    one = C["w5"].best(s, sf, 7)
    counted = C["w5"].frame(s, sf).groupBy(assign.partition_id(F.col("key"), one).alias("pid")).agg(F.count("*").alias("cnt"))
    return counted.agg(table_functions.breadth_aggregate()("pid", "cnt").alias("breadth"))


add("breadth_udaf", _breadth_udaf, t.with_parts(C["w5"].source, 7, "SELECT max(cnt) FILTER (pid % 2 = 0) AS breadth FROM s_p"))

# --- pairs and joins --------------------------------------------------------------------------------------------------------------

CACHED = costs.hash_join(cache_rows=500, probe_miss=4)
PAIR_COSTS = {"total": "total", "largest": "largest", "left_only": "left_only", "right_only": "right_only", "hash_join": "hash_join", "cached": CACHED}
_LEFT, _RIGHT = C["custkey"].source, C["user"].source


def _pair(s, sf, k=7, cost="hash_join") -> PairSplitters:
    return pair.optimal_pair_splitters(C["custkey"].frame(s, sf), "key", C["user"].frame(s, sf), "key", k, cost)


add("pair_cdf", lambda s, sf: cdf.pair_cdf(C["custkey"].frame(s, sf), "key", C["user"].frame(s, sf), "key"), f"WITH {t.pair_keys(_LEFT, _RIGHT)} SELECT key, n1, n2, lo1, hi1, lo2, hi2 FROM pk")
for _n, _cost in PAIR_COSTS.items():
    add(f"pair_splitters_{_n}", lambda s, sf, c=_cost: _pair(s, sf, 7, c).partition_rows(s).select("pid", "kind", "n1", "n2", "cost"), f"WITH RECURSIVE {t.pair_splitters(_LEFT, _RIGHT, 7, _n)} SELECT * FROM pp")

_NATIONS = ("SELECT c_nationkey::BIGINT AS key FROM customer", "SELECT s_nationkey::BIGINT AS key FROM supplier")


def _product(s, sf):
    """The cost of a nested loop, on keys few enough for SQL to walk every possible bound."""
    a, b = (tables.load(s, sf, n).select(F.col(c).cast("long").alias("key")) for n, c in (("customer", "c_nationkey"), ("supplier", "s_nationkey")))
    return pair.optimal_pair_splitters(a, "key", b, "key", 3, "product").partition_rows(s).select("pid", "kind", "n1", "n2", "cost")


add("pair_splitters_product", _product, f"WITH RECURSIVE {t.pair_splitters(*_NATIONS, 3, 'product')} SELECT * FROM pp")


def _task_costs(s, sf):
    """Bound of the open parts, whether no task costs more than its share and one part or piece, and whether the rows are placed as planned."""
    a, b = _sides(s, sf)
    sizes = _pair(s, sf, 63)
    plan = joining.join_plan(sizes, 8)
    share, near = -(-sum(sizes.costs) // 8), []
    for df, counts, side in ((a, sizes.left, True), (b, sizes.right, False)):
        planned = [0] * plan.total
        for places, cut_left, n in zip(plan.tasks, plan.cut_left, counts, strict=True):
            for task in places:
                planned[task] += -(-n // len(places)) if cut_left == side else n
        placed = {r["__task"]: r["count"] for r in joining._placed(df, "key", sizes.keys, sizes.key_type, plan, side).groupBy("__task").count().collect()}
        near += [abs(placed.get(i, 0) - n) <= 0.05 * sum(counts) / 8 for i, n in enumerate(planned)]
    return rows(s, [(sizes.bound, max(plan.loads) <= share + max(plan.costs), all(near))], "bound long, planned boolean, placed boolean")


add("join_task_costs", _task_costs, f"WITH RECURSIVE {t.pair_splitters(_LEFT, _RIGHT, 63, 'hash_join', 0, '6000')} SELECT DISTINCT bound, true AS planned, true AS placed FROM ps")
add("work_units", lambda s, sf: _pair(s, sf, 3).partition_rows(s).select("pid", "kind", "n1", "n2", "cost"), f"WITH RECURSIVE {t.pair_splitters(_LEFT, _RIGHT, 3, 'hash_join')} SELECT * FROM pp")


def _pair_greedy(s, sf):
    """The walk's splitters; no row if 7 do not keep the bound."""
    found = pair.greedy_pair_splitters(C["custkey"].frame(s, sf), "key", C["user"].frame(s, sf), "key", 7, 6000)
    return rows(s, [(i + 1, k) for i, k in enumerate(found.keys)] if found else [], "ordinal int, key long")


add("pair_greedy", _pair_greedy, f"WITH RECURSIVE {t.pair_splitters(_LEFT, _RIGHT, 7, 'hash_join', 6000, '6000')} SELECT ordinal, key FROM ps")


def _pair_contest(s, sf):
    """Greatest cost of an open part under the pair's own optimum and under each table's own set."""
    a, b = C["custkey"].frame(s, sf), C["user"].frame(s, sf)
    out = [("pair", _pair(s, sf).bound)]
    for name, df in (("left", a), ("right", b)):
        out.append((name, pair.counted(a, "key", b, "key", pair.single_side_splitters(df, "key", 7), "hash_join").bound))
    return rows(s, out, "splitters string, cost long")


def _single_cost(name: str, source: str) -> str:
    return f"""(WITH RECURSIVE {t.chosen(source, 7)}, x AS (SELECT {t.pid('key')} AS pid, 1 AS a, 0 AS b FROM ({_LEFT}), s_a UNION ALL SELECT {t.pid('key')}, 0, 1 FROM ({_RIGHT}), s_a),
y AS (SELECT pid, sum(a) AS a, sum(b) AS b FROM x WHERE pid % 2 = 0 GROUP BY pid) SELECT '{name}' AS splitters, max(3 * least(a, b) + greatest(a, b))::BIGINT AS cost FROM y)"""


add("pair_vs_single_cost", _pair_contest, f"(WITH RECURSIVE {t.pair_splitters(_LEFT, _RIGHT, 7, 'hash_join')} SELECT 'pair' AS splitters, max(bound) AS cost FROM ps) UNION ALL {_single_cost('left', _LEFT)} UNION ALL {_single_cost('right', _RIGHT)}")


def _sides(s, sf):
    a = tables.load(s, sf, "orders").select(F.col("o_custkey").alias("key"), "o_orderkey")
    b = tables.load(s, sf, "events").select(F.col("user_id").alias("key"), "event_id")
    return a, b


def _join(how: str, **more):
    def query(s, sf):
        a, b = _sides(s, sf)
        out = joining.split_join(a, b, "key", _pair(s, sf), how, **more)
        return _summed(out)

    return query


def _summed(out: DataFrame) -> DataFrame:
    events = F.coalesce(F.sum("event_id"), F.lit(0)) if "event_id" in out.columns else F.lit(0)
    return out.groupBy("key").agg(F.count("*").alias("cnt"), F.coalesce(F.sum("o_orderkey"), F.lit(0)).cast("long").alias("orders"), events.cast("long").alias("events"))


_A, _B = "(SELECT o_custkey AS key, o_orderkey FROM orders) a", "(SELECT user_id AS key, event_id FROM events) b"
_SUMS = "count(*) AS cnt, coalesce(sum(o_orderkey), 0)::BIGINT AS orders"
for _h, _sql in {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN"}.items():
    add(f"split_join_{_h}", _join(_h), f"SELECT key, {_SUMS}, coalesce(sum(event_id), 0)::BIGINT AS events FROM {_A} {_sql} {_B} USING (key) GROUP BY key")
    add(f"split_join_{_h}_salted", _join(_h, max_rows_per_task=50), SQL[f"split_join_{_h}"])
for _h, _sql in {"left_semi": "SEMI JOIN", "left_anti": "ANTI JOIN"}.items():
    add(f"split_join_{_h}", _join(_h), f"SELECT key, {_SUMS}, 0::BIGINT AS events FROM {_A} {_sql} {_B} USING (key) GROUP BY key")
    add(f"split_join_{_h}_salted", _join(_h, max_rows_per_task=50), SQL[f"split_join_{_h}"])
for _hint in ("broadcast", "merge", "shuffle_hash"):
    add(f"split_join_{_hint}", _join("inner", hint=_hint), SQL["split_join_inner"])
    add(f"join_{_hint}", lambda s, sf, h=_hint: _summed(baselines.plain_join(*_sides(s, sf), "key", h)), SQL["split_join_inner"])


def _skewed_join(s, sf):
    a = _w3_lines(s, sf).select("key", "l_orderkey")
    b = tables.load(s, sf, "part").select((F.col("p_partkey") - 1).alias("key"), "p_size")
    sizes = pair.optimal_pair_splitters(a, "key", b, "key", 7)
    return joining.split_join(a, b, "key", sizes, "inner", max_rows_per_task=2000).groupBy("key").agg(F.count("*").alias("cnt"), F.sum("p_size").alias("sizes"))


add("join_skewed_salted", _skewed_join, f"SELECT key, count(*) AS cnt, sum(p_size)::BIGINT AS sizes FROM ({_W3_LINES}) JOIN (SELECT p_partkey - 1 AS key, p_size FROM part) USING (key) GROUP BY key")


def _theta(s, sf):
    spans = s.range(0, 40).select((F.col("id") * 50).alias("low"), (F.col("id") * 50 + 75).alias("high"))
    return joining.range_join(C["partkey"].frame(s, sf), "key", spans, "low", "high", C["partkey"].best(s, sf, 7)).groupBy("low", "high").agg(F.count("*").alias("cnt"))


add("theta_bounds_join", _theta, "SELECT low, high, count(*) AS cnt FROM lineitem JOIN (SELECT i * 50 AS low, i * 50 + 75 AS high FROM range(40) x(i)) ON l_partkey >= low AND l_partkey < high GROUP BY ALL")
_KEYSETS = {"union": (lambda a, b: a.union(b).distinct(), "UNION"), "intersect": (lambda a, b: a.intersect(b), "INTERSECT"), "except": (lambda a, b: a.exceptAll(b).distinct(), "EXCEPT")}
for _n, (_op, _sql) in _KEYSETS.items():
    add(f"{_n}_keys", lambda s, sf, op=_op: op(C["custkey"].frame(s, sf).distinct(), C["user"].frame(s, sf).distinct()), f"SELECT DISTINCT o_custkey AS key FROM orders {_sql} SELECT DISTINCT user_id FROM events")

# --- estimates ------------------------------------------------------------------------------------------------------------------------

_SPANS = [(100, 400), (247, 1000), (0, 2000), (900, 901), (1500, 1600)]


def _range_selectivity(s, sf):
    one = C["partkey"].best(s, sf, 7)
    df = C["partkey"].frame(s, sf)
    true = df.agg(*[F.count_if((F.col("key") >= a) & (F.col("key") < b)).alias(f"c{i}") for i, (a, b) in enumerate(_SPANS)]).first()
    return rows(s, [(a, b, e.low, e.high, true[i], e.low <= true[i] <= e.high, e.low <= e.value <= e.high) for i, (a, b) in enumerate(_SPANS) for e in [estimate.range_rows(one, a, b)]], "lo int, hi int, low long, high long, truth long, held boolean, inside boolean")


_SPAN_ROWS = ", ".join(f"({a}, {b})" for a, b in _SPANS)
add("range_selectivity", _range_selectivity, t.with_parts(C["partkey"].source, 7, f"""
SELECT lo, hi, greatest(0, b.before - a.before - CASE WHEN a.pid % 2 = 0 THEN a.cnt ELSE 0 END)::BIGINT AS low, (b.before + CASE WHEN b.pid % 2 = 0 THEN b.cnt ELSE 0 END - a.before)::BIGINT AS high,
 (SELECT count(*) FROM s_src WHERE key >= lo AND key < hi) AS truth, true AS held, true AS inside
FROM v, s_a JOIN LATERAL (SELECT pid, cnt, "offset" AS before FROM s_p WHERE pid = {t.pid('v.lo')}) a ON true JOIN LATERAL (SELECT pid, cnt, "offset" AS before FROM s_p WHERE pid = {t.pid('v.hi')}) b ON true""", f"v AS (SELECT * FROM (VALUES {_SPAN_ROWS}) v(lo, hi))"))  # fmt: skip


def _eq_selectivity(s, sf):
    one = C["w3"].best(s, sf, 7)
    return rows(s, [(k, e.low, e.high) for k in one.keys for e in [estimate.eq_rows(one, k)]], "key long, low long, high long")


add("eq_selectivity", _eq_selectivity, f"WITH RECURSIVE {t.chosen(C['w3'].source, 7)} SELECT key, eq_cnt AS low, eq_cnt AS high FROM s")
add("equi_depth", lambda s, sf: rows(s, estimate.equi_depth(C["w5"].frame(s, sf), "key", 8), "upper long, cnt long"), f"""WITH d AS (SELECT row_number() OVER (ORDER BY key) AS r, count(*) OVER () AS n, key FROM ({C['w5'].source})),
q AS (SELECT DISTINCT key FROM d, range(1, 9) x(i) WHERE r = (i * n + 7) // 8), c AS (SELECT q.key AS upper, (SELECT count(*) FROM d WHERE d.key <= q.key) AS hi FROM q) SELECT upper, (hi - coalesce(lag(hi) OVER (ORDER BY upper), 0))::BIGINT AS cnt FROM c""")  # fmt: skip
add("compressed_hist", lambda s, sf: rows(s, [(k, c) for k, c in estimate.compressed(C["w3"].frame(s, sf), "key", 8)[0].items()], "key long, cnt long"), f"SELECT key, cnt FROM (SELECT key, count(*) AS cnt FROM ({C['w3'].source}) GROUP BY key) WHERE cnt * 8 >= (SELECT count(*) FROM lineitem)")
add("compressed_hist_light", lambda s, sf: rows(s, estimate.compressed(C["w3"].frame(s, sf), "key", 8)[1], "upper long, cnt long"), f"""WITH f AS (SELECT key, count(*)::BIGINT AS cnt FROM ({C['w3'].source}) GROUP BY key), h AS (SELECT count(*) AS h FROM f WHERE cnt * 8 >= (SELECT sum(cnt) FROM f)),
l AS (SELECT key, (sum(cnt) OVER (ORDER BY key))::BIGINT AS hi, (sum(cnt) OVER (ORDER BY key) - cnt)::BIGINT AS lo, (SELECT 8 - h FROM h) AS shares, sum(cnt) OVER () AS n FROM f WHERE cnt * 8 < (SELECT sum(cnt) FROM f)),
q AS (SELECT DISTINCT key, hi FROM l, range(1, 9) x(i) WHERE i <= shares AND (i * n + shares - 1) // shares > lo AND (i * n + shares - 1) // shares <= hi) SELECT key AS upper, (hi - coalesce(lag(hi) OVER (ORDER BY hi), 0))::BIGINT AS cnt FROM q""")  # fmt: skip
add("approx_sum", lambda s, sf: estimate.approx_sum(tables.load(s, sf, "lineitem").withColumn("n", F.col("l_linenumber").cast("double")), "l_partkey", C["partkey"].best(s, sf, 7), "n", 300, 1200),
    t.with_parts(C["partkey"].source, 7, """SELECT sum(CASE WHEN whole THEN total WHEN edge THEN total / 2 ELSE 0 END) AS value, sum(CASE WHEN whole THEN total ELSE 0 END) AS low, sum(CASE WHEN whole OR edge THEN total ELSE 0 END) AS high
FROM (SELECT total, (pid > a AND pid < b) OR (pid = a AND a % 2 = 1 AND a < b) AS whole, (pid = a AND a % 2 = 0) OR (pid = b AND b % 2 = 0) AS edge FROM g, e)""",
    f"g AS (SELECT {t.pid('l_partkey')} AS pid, sum(l_linenumber)::DOUBLE AS total FROM lineitem, s_a GROUP BY ALL), e AS (SELECT {t.pid('300')} AS a, {t.pid('1200')} AS b FROM s_a)"))


def _estimate_errors(s, sf):
    one = C["value"].best(s, sf, 63)
    df = C["value"].frame(s, sf)
    spans = [(a, a + w) for a in (0.0, 10.0, 40.0) for w in (1.0, 10.0, 50.0)]
    true = df.agg(*[F.count_if((F.col("key") >= a) & (F.col("key") < b)).alias(f"c{i}") for i, (a, b) in enumerate(spans)]).first()
    return rows(s, [(a, b, measures.estimate_error(estimate.range_rows(one, a, b).value, true[i], one.n)) for i, (a, b) in enumerate(spans)], "lo double, hi double, error double")


def _below(side: str) -> str:
    """Estimated rows below a span's end, as the parts tell it."""
    inside = f"least(1.0, greatest(0.0, ((v.{side} - lower) / (upper - lower))::DOUBLE))"
    return f"""(SELECT CASE WHEN pid % 2 = 1 OR cnt = 0 THEN "offset"::DOUBLE ELSE "offset" + (CASE WHEN lower IS NULL OR upper IS NULL THEN 0.5 ELSE {inside} END) * cnt END FROM s_p WHERE pid = {t.pid('v.' + side)})"""


_ERROR_SPANS = ", ".join(f"({a}::DOUBLE, {a + w}::DOUBLE)" for a in (0.0, 10.0, 40.0) for w in (1.0, 10.0, 50.0))
add("estimate_errors", _estimate_errors, t.with_parts(C["value"].source, 63, f"""
SELECT lo, hi, abs(greatest(0.0, {_below('hi')} - {_below('lo')}) - (SELECT count(*) FROM s_src WHERE key >= lo AND key < hi)) / (SELECT count(*) FROM s_src) AS error FROM v, s_a""", f"v AS (SELECT * FROM (VALUES {_ERROR_SPANS}) v(lo, hi))"))  # fmt: skip

# --- hierarchy, maintenance, sampling -----------------------------------------------------------------------------------------------------

add("hierarchy_levels", lambda s, sf: rows(s, [(k, x.m, x.bound) for k, x in hierarchy.build(C["partkey"].frame(s, sf), "key", 16)[0].items()], "k int, m int, bound long"), " UNION ALL ".join(f"(WITH RECURSIVE {t.chosen(C['partkey'].source, k)} SELECT {k} AS k, count(*)::INT AS m, max(bound) AS bound FROM s)" for k in (1, 2, 4, 8, 16)))
add("hierarchy_effort", lambda s, sf: rows(s, [(k, p) for k, p in hierarchy.build(C["orderkey"].frame(s, sf), "key", 512)[1].items()], "k int, probes long"))
add("hierarchy_choose", lambda s, sf: rows(s, [(r, hierarchy.choose(hierarchy.build(C["partkey"].frame(s, sf), "key", 16)[0], rows=r).k) for r in (20_000, 10_000, 5_000)], "max_rows int, k int"),
    "SELECT max_rows, min(k)::INT AS k FROM (VALUES (20000), (10000), (5000)) v(max_rows), (" + SQL["hierarchy_levels"] + ") WHERE bound <= max_rows GROUP BY 1")


def _subset(s, sf):
    levels, _ = hierarchy.build(C["w5"].frame(s, sf), "key", 16)
    return rows(s, [(k, hierarchy.subset(levels[16], k).breadth >= levels[k].bound) for k in (1, 2, 4, 8)], "k int, no_better boolean")


add("subset_vs_optimal", _subset, "SELECT k, true AS no_better FROM (VALUES (1), (2), (4), (8)) v(k)")
_OLD, _NEW = "o_orderdate < '1999-01-01'", "o_orderdate >= '1999-01-01'"


def _maintained(s, sf):
    orders = tables.load(s, sf, "orders").select(F.col("o_custkey").alias("key"), "o_orderdate", "o_orderkey")
    base = orders.filter(_OLD)
    one = search.optimal_splitters(base, "key", 7)
    inserted = maintain.apply(one, orders.filter(_NEW))
    deleted = maintain.apply(inserted, orders.filter("o_orderkey % 10 = 0").withColumn("op", F.lit("-")), op="op")
    return orders, one, inserted, deleted


def _sizes(s, one: SplitterSet) -> DataFrame:
    return one.partition_rows(s).select("pid", "cnt")


def _maintained_sql(where: str, tail: str = "SELECT r.pid::INT AS pid, coalesce(cnt, 0)::BIGINT AS cnt FROM (SELECT unnest(range(0, 2 * m + 1)) AS pid FROM s_a) r LEFT JOIN g ON g.pid = r.pid") -> str:
    source = f"SELECT o_custkey AS key FROM orders WHERE {_OLD}"
    return f"WITH RECURSIVE {t.chosen(source, 7)}, g AS (SELECT {t.pid('o_custkey')} AS pid, count(*) AS cnt FROM orders, s_a WHERE {where} GROUP BY ALL) {tail}"


add("maintain_insert", lambda s, sf: _sizes(s, _maintained(s, sf)[2]), _maintained_sql("true"))
add("maintain_delete", lambda s, sf: _sizes(s, _maintained(s, sf)[3]), _maintained_sql("o_orderkey % 10 <> 0"))


def _drift(s, sf):
    orders, _, inserted, _ = _maintained(s, sf)
    kept, fresh = maintain.drift(orders, "key", inserted)
    return rows(s, [(kept, fresh)], "maintained long, optimum long")


add("drift", _drift, f"SELECT (SELECT max(cnt) FROM ({_maintained_sql('true')}) WHERE pid % 2 = 0) AS maintained, (SELECT max(bound) FROM ({t.splitters(C['custkey'].source, 7)})) AS optimum")


def _rebuild(s, sf):
    """The burst falls behind the last splitter, whatever keys the table has: all of it goes to the last part."""
    _, one, _, _ = _maintained(s, sf)
    last = one.keys[-1] if one.m else 0
    burst = s.range(0, 20_000).select((F.col("id") % 97 + last + 1).alias("key"))
    after = maintain.apply(one, burst)
    return rows(s, [("as built", maintain.needs_rebuild(one), one.breadth), ("after a burst", maintain.needs_rebuild(after), after.breadth)], "state string, due boolean, breadth long")


add("rebuild_flag", _rebuild, f"WITH g AS ({_maintained_sql(_OLD)}) SELECT 'as built' AS state, false AS due, max(cnt) AS breadth FROM g WHERE pid % 2 = 0 UNION ALL SELECT 'after a burst', true, max(cnt) + 20000 FROM g WHERE pid = (SELECT max(pid) FROM g)")
_SAMPLE_ID = "(l_orderkey * 8 + l_linenumber)"


def _sample_source(k: int) -> str:
    return f"SELECT {C['w3'].duck} AS key FROM lineitem WHERE (({_SAMPLE_ID}::BIGINT % {online.P}) * {online.MULTIPLIER}) % {online.P} < (SELECT ({10 * k}::BIGINT * {online.P} + count(*) - 1) // count(*) FROM lineitem)"


def _sampled(s, sf, k=63):
    return _w3_lines(s, sf).select("key", F.expr(_SAMPLE_ID).alias("row_id")), F.col("row_id"), k


add("sampled_splitters", lambda s, sf: online.sampled_splitters(_sampled(s, sf)[0], "key", 63, row_id=F.col("row_id")).splitter_rows(s), t.splitters(_sample_source(63), 63))
add("sampled_heavy", lambda s, sf: online.heavy_keys(_sampled(s, sf)[0], "key", 0.1, 63, row_id=F.col("row_id")), f"SELECT key, cnt FROM (SELECT key, count(*) AS cnt FROM ({C['w3'].source}) GROUP BY key) WHERE cnt >= 0.1 * (SELECT count(*) FROM lineitem) AND key IN (SELECT key FROM ({_sample_source(63)}) GROUP BY key HAVING count(*) >= 0.1 * (SELECT count(*) FROM ({_sample_source(63)})))")
add("sample_breadth_ratio", lambda s, sf: rows(s, [(k, online.evaluate(_sampled(s, sf)[0], "key", k, row_id=F.col("row_id"))) for k in (7, 31)], "k int, ratio double"),
    " UNION ALL ".join(f"""(WITH RECURSIVE {t.chosen(_sample_source(k), k, name='z')}, {t.chosen(C['w3'].source, k)},
g AS (SELECT {t.pid('key', 'z')} AS pid, count(*) AS cnt FROM s_src, z_a GROUP BY ALL) SELECT {k} AS k, (SELECT max(cnt) FROM g WHERE pid % 2 = 0)::DOUBLE / greatest(1, (SELECT max(bound) FROM s)) AS ratio)""" for k in (7, 31)))  # fmt: skip

# --- two dimensions -----------------------------------------------------------------------------------------------------------------------

_XS, _YS = "SELECT l_partkey AS key FROM lineitem", "SELECT l_suppkey AS key FROM lineitem"
_GRID = f"WITH RECURSIVE {t.chosen(_XS, 3, name='x')}, {t.chosen(_YS, 3, name='y')}, g AS (SELECT {t.pid('l_partkey', 'x')} AS px, {t.pid('l_suppkey', 'y')} AS py FROM lineitem, x_a, y_a)"


def _grid(s, sf):
    return multidim.grid(tables.load(s, sf, "lineitem").select("l_partkey", "l_suppkey"), "l_partkey", "l_suppkey", 3, 3)[0]


add("grid_cells", lambda s, sf: multidim.cells(_grid(s, sf)), f"{_GRID} SELECT px, py, count(*) AS cnt FROM g GROUP BY ALL")
add("grid_profile", lambda s, sf: measures.grid_profile(multidim.cells(_grid(s, sf))), f"{_GRID} SELECT count(*) AS filled, max(cnt) AS largest, sum(cnt)::BIGINT AS total FROM (SELECT count(*) AS cnt FROM g GROUP BY px, py)")
add("grid_marginals", lambda s, sf: _grid(s, sf).groupBy("px").agg(F.count("*").alias("cnt")), f"{_GRID} SELECT px, count(*) AS cnt FROM g GROUP BY px")
add("cube_px_py", lambda s, sf: _grid(s, sf).cube("px", "py").agg(F.count("*").alias("cnt")), f"{_GRID} SELECT px, py, count(*) AS cnt FROM g GROUP BY CUBE (px, py)")


def _nested_sql(ky: int, tail: str) -> str:
    return f"""WITH RECURSIVE {t.chosen(_XS, 3, name='x')}, d AS (SELECT {t.pid('l_partkey', 'x')} AS px, l_suppkey AS y FROM lineitem, x_a),
f AS (SELECT px, y, count(*)::BIGINT AS cnt FROM d GROUP BY ALL), n AS (SELECT px, sum(cnt)::BIGINT AS n FROM f GROUP BY px),
c AS MATERIALIZED (SELECT px, y, cnt, (sum(cnt) OVER (PARTITION BY px ORDER BY y))::BIGINT AS hi, (sum(cnt) OVER (PARTITION BY px ORDER BY y) - cnt)::BIGINT AS lo FROM f),
b AS (SELECT px, unnest(range(0, greatest(0, (n - {ky} + {ky}) // ({ky} + 1)) + 1)) AS b FROM n),
w AS (SELECT px, b, 0 AS step, 0::BIGINT AS start, NULL::BIGINT AS y FROM b
  UNION ALL SELECT w.px, w.b, w.step + 1, c.hi, c.y FROM w JOIN c ON c.px = w.px AND c.lo <= w.start + w.b AND c.hi > w.start + w.b WHERE w.step <= {ky}),
best AS (SELECT px, min(b) AS b FROM (SELECT px, b FROM w GROUP BY px, b HAVING max(step) <= {ky}) GROUP BY px),
ys AS (SELECT w.px, step::INT AS ordinal, w.y AS key, w.b::BIGINT AS bound FROM w JOIN best ON best.px = w.px AND best.b = w.b WHERE step > 0) {tail}"""


def _nested(s, sf, **more):
    df = tables.load(s, sf, "lineitem").select("l_partkey", "l_suppkey")
    return (df, *multidim.nested_splitters(df, "l_partkey", "l_suppkey", 3, 3, **more))


add("nested_splitters", lambda s, sf: _nested(s, sf)[2], _nested_sql(3, "SELECT * FROM ys"))
add("nested_cells", lambda s, sf: multidim.nested_cells(_nested(s, sf)[0], "l_partkey", "l_suppkey", *_nested(s, sf)[1:]), _nested_sql(3, ", a AS (SELECT px, list(key ORDER BY key) AS keys FROM ys GROUP BY px) SELECT d.px, (2 * len(list_filter(keys, lambda e: e <= d.y)) - CASE WHEN list_contains(keys, d.y) THEN 1 ELSE 0 END)::INT AS py, count(*) AS cnt FROM d JOIN a ON a.px = d.px GROUP BY ALL"))


def _budget_sql(weight: str) -> str:
    """As the nested sets, with 20 splitters shared out by a weight of the parts, by largest remainders."""
    return f"""WITH RECURSIVE {t.chosen(_XS, 3, name='x')}, d AS (SELECT {t.pid('l_partkey', 'x')} AS px, l_suppkey AS y FROM lineitem, x_a),
f AS (SELECT px, y, count(*)::BIGINT AS cnt FROM d GROUP BY ALL), n AS (SELECT px, sum(cnt)::BIGINT AS n, ({weight})::DOUBLE AS weight FROM f GROUP BY px),
e AS (SELECT px, 20 * weight / (SELECT sum(weight) FROM n) AS exact FROM n),
r AS (SELECT px, floor(exact)::INT AS whole, row_number() OVER (ORDER BY floor(exact) - exact, px) AS place FROM e),
kk AS (SELECT px, whole + CASE WHEN place <= 20 - (SELECT sum(whole) FROM r) THEN 1 ELSE 0 END AS ky FROM r),
c AS MATERIALIZED (SELECT px, y, cnt, (sum(cnt) OVER (PARTITION BY px ORDER BY y))::BIGINT AS hi, (sum(cnt) OVER (PARTITION BY px ORDER BY y) - cnt)::BIGINT AS lo FROM f),
b AS (SELECT px, ky, unnest(range(0, n // (ky + 1) + 1)) AS b FROM n JOIN kk USING (px)),
w AS (SELECT px, ky, b, 0 AS step, 0::BIGINT AS start, NULL::BIGINT AS y FROM b
  UNION ALL SELECT w.px, w.ky, w.b, w.step + 1, c.hi, c.y FROM w JOIN c ON c.px = w.px AND c.lo <= w.start + w.b AND c.hi > w.start + w.b WHERE w.step <= w.ky),
best AS (SELECT px, min(b) AS b FROM (SELECT px, ky, b FROM w GROUP BY px, ky, b HAVING max(step) <= ky) GROUP BY px)
SELECT w.px, step::INT AS ordinal, w.y AS key, w.b::BIGINT AS bound FROM w JOIN best ON best.px = w.px AND best.b = w.b WHERE step > 0"""


for _by, _weight in {"rows": "sum(cnt)", "y_distinct": "count(*)", "y_range": "max(y) - min(y)"}.items():
    add(f"nested_budget_{_by}", lambda s, sf, by=_by: _nested(s, sf, budget=20, by=by)[2], _budget_sql(_weight))
add("kd_cells", lambda s, sf: multidim.kd_split(tables.load(s, sf, "lineitem").select("l_partkey", "l_suppkey"), ["l_partkey", "l_suppkey"], 2).groupBy("node").agg(F.count("*").alias("cnt")), """
WITH a AS (SELECT l_partkey AS x, l_suppkey AS y, CASE WHEN l_partkey > (SELECT quantile_disc(l_partkey, 0.5) FROM lineitem) THEN 3 ELSE 2 END AS node FROM lineitem), m AS (SELECT node, quantile_disc(y, 0.5) AS m FROM a GROUP BY node)
SELECT (2 * a.node + CASE WHEN y > m THEN 1 ELSE 0 END)::INT AS node, count(*) AS cnt FROM a JOIN m USING (node) GROUP BY 1""")  # fmt: skip

# --- stored layouts and streams -----------------------------------------------------------------------------------------------------------


def _pruned(s, sf):
    one = C["partkey"].best(s, sf, 7)
    path = folder(s)
    store.write_partitioned(C["partkey"].frame(s, sf), "key", one, path)
    found = prune.scan_range(s.read.parquet(path), one, "key", 300, 700)
    return found.groupBy("pid").agg(F.count("*").alias("cnt"))


add("prune_range_scan", _pruned, f"WITH RECURSIVE {t.chosen(C['partkey'].source, 7)} SELECT {t.pid('key')} AS pid, count(*) AS cnt FROM s_src, s_a WHERE key >= 300 AND key < 700 GROUP BY ALL")


def _stored(s, sf):
    one, path = C["shipdate"].best(s, sf, 7), folder(s)
    store.save(s, one, path)
    return store.load(s, path).partition_rows(s)


add("stored_set", _stored, t.with_parts(C["shipdate"].source, 7, "SELECT * FROM s_p"))
_EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def _replay(s, sf) -> DataFrame:
    return s.readStream.schema(_EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf)


def _ran(s, out: DataFrame, mode: str = "complete") -> DataFrame:
    name = f"stream_{uuid.uuid4().hex}"
    out.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", folder(s)).trigger(availableNow=True).start().awaitTermination()
    return s.table(name)


_PLACED = f"WITH RECURSIVE {t.chosen(C['user'].source, 7)}, e AS (SELECT ts, {t.pid('user_id')} AS pid FROM events, s_a)"
add("stream_tumbling_counts", lambda s, sf: _ran(s, stream_counts.windowed(_replay(s, sf), "user_id", C["user"].best(s, sf, 7), "1 day")), f"{_PLACED} SELECT date_trunc('day', ts)::TIMESTAMP AS start, pid, count(*) AS cnt FROM e GROUP BY ALL")
add("stream_sliding_counts", lambda s, sf: _ran(s, stream_counts.windowed(_replay(s, sf), "user_id", C["user"].best(s, sf, 7), "2 days", "1 day")), f"{_PLACED} SELECT (date_trunc('day', ts) - INTERVAL (i) DAY)::TIMESTAMP AS start, pid, count(*) AS cnt FROM e, range(2) x(i) GROUP BY ALL")
add("stream_sessions", lambda s, sf: _ran(s, stream_counts.sessions(_replay(s, sf), "user_id", C["user"].best(s, sf, 7), "30 minutes")), f"""{_PLACED}, g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY pid ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY pid ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS new FROM e),
h AS (SELECT *, sum(new) OVER (PARTITION BY pid ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g) SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS stop, pid, count(*) AS cnt FROM h GROUP BY pid, session""")  # fmt: skip
add("stream_dedup", lambda s, sf: _ran(s, stream_counts.deduplicated(_replay(s, sf), ["event_id"]).select("event_id", "user_id"), "append"), "SELECT DISTINCT event_id, user_id FROM events")
add("stream_running_counts", lambda s, sf: _ran(s, stream_counts.running_counts(_replay(s, sf), "user_id", C["user"].best(s, sf, 7)), "update"), f"{_PLACED} SELECT pid, count(*) AS cnt FROM e GROUP BY pid")


def _followed(s, sf):
    first = tables.load(s, sf, "events").filter("ts < '2024-01-05'").select(F.col("user_id").alias("key"))
    kept = stream_counts.Maintained(search.optimal_splitters(first, "key", 7), "user_id")
    kept.follow(_replay(s, sf).filter("ts >= '2024-01-05'"), folder(s)).awaitTermination()
    return _sizes(s, kept.splitters)


_FIRST = "SELECT user_id AS key FROM events WHERE ts < '2024-01-05'"
add("stream_maintained", _followed, f"WITH RECURSIVE {t.chosen(_FIRST, 7)}, g AS (SELECT {t.pid('user_id')} AS pid, count(*) AS cnt FROM events, s_a GROUP BY ALL) SELECT r.pid::INT AS pid, coalesce(cnt, 0)::BIGINT AS cnt FROM (SELECT unnest(range(0, 2 * m + 1)) AS pid FROM s_a) r LEFT JOIN g ON g.pid = r.pid")


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Optimal splitters of the part keys, with a recount of every part from the rows."""
    one = C["partkey"].best(spark, sf, 7)
    recount = C["partkey"].frame(spark, sf).groupBy(assign.partition_id(F.col("key"), one).alias("pid")).agg(F.count("*").alias("recounted"))
    return one.partition_rows(spark).join(recount, "pid", "left").withColumn("recounted", F.coalesce("recounted", F.lit(0).cast("long")))


add("flagship", flagship, t.with_parts(C["partkey"].source, 7, "SELECT *, cnt AS recounted FROM s_p"))
