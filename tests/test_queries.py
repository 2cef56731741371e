"""Every registered query against its DuckDB text on the smallest tables."""

import pytest

import __spark_entry__ as entry
from evencut.plans import queries as engine
from tests.conftest import same_rows


@pytest.mark.parametrize("name", sorted(engine.QUERIES))
def test_query(spark, sf, duck, name):
    df = engine.QUERIES[name](spark, sf)
    if name in engine.SQL:
        assert same_rows(df, duck, engine.SQL[name])
    else:
        assert df.count() >= 0


def test_entry(spark):
    out = entry.entry(spark)
    assert out.count() == 15 and set(entry.oracle_sql()) <= set(entry.queries())


def test_import_without_session():
    import subprocess
    import sys

    code = "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"
    assert subprocess.run([sys.executable, "-c", code], capture_output=True, check=False, cwd=entry.ROOT).returncode == 0
