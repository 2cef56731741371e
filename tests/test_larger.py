"""Queries with a fixed bound or batch, on tables of more rows and keys than the smallest ones."""

import duckdb
import pytest

from evencut.plans import queries as engine
from tests.conftest import same_rows

TABLES = {
    "orders": "SELECT i AS o_orderkey, (i * 7919) % {keys} AS o_custkey, TIMESTAMP '1995-01-01' + to_days((i * 31 % 2400)::INT) AS o_orderdate FROM range({rows}) r(i)",
    "events": "SELECT i AS event_id, (i * 31) % ({keys} // 10) AS user_id FROM range({rows}) r(i)",
    "lineitem": "SELECT i AS l_orderkey, (i * 7919) % {keys} AS l_partkey FROM range(3 * {rows}) r(i)",
}


@pytest.fixture(scope="module", params=[(40_000, 9_000), (10_000, 1_000)], ids=["larger", "smaller"])
def tables(tmp_path_factory, request):
    """Folder, DuckDB views on it, and whether the fixed bounds are too tight for 7 splitters."""
    rows, keys = request.param
    folder, con = tmp_path_factory.mktemp("tables"), duckdb.connect()
    for name, sql in TABLES.items():
        con.execute(f"COPY ({sql.format(rows=rows, keys=keys)}) TO '{folder}/{name}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{folder}/{name}.parquet'")
    return str(folder), con, rows == 40_000


@pytest.mark.parametrize("name", ["pair_greedy", "greedy_bound_partkey", "recursive_cte_greedy"])
def test_bound_beyond_reach(spark, tables, name):
    folder, con, tight = tables
    out = engine.QUERIES[name](spark, folder)
    assert same_rows(out, con, engine.SQL[name])
    assert (out.count() == 0) == tight


def test_burst_in_last_part(spark, tables):
    folder, con, _ = tables
    assert same_rows(engine.QUERIES["rebuild_flag"](spark, folder), con, engine.SQL["rebuild_flag"])
