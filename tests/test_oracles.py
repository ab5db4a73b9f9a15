"""Every query that has SQL gives the same rows as DuckDB on the smallest tables."""

import glob
import os

import duckdb
import pytest

from treecorr.plans import registry

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    c.execute("SET timezone = 'UTC'")
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


def plain(rows):
    return sorted(tuple("" if v is None or v != v else repr(float(v)) if isinstance(v, float) else str(v) for v in r) for r in rows)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query(spark, con, name):
    out = registry.queries()[name](spark, SF)
    names = sorted(out.columns)
    want = con.sql(registry.oracle_sql()[name])
    assert sorted(want.columns) == names
    assert plain(out.select(*names).collect()) == plain(con.sql(f"SELECT {', '.join(names)} FROM ({registry.oracle_sql()[name]})").fetchall())


@pytest.mark.parametrize("name", ["nodes_page", "wrap_mixed_page", "ranking_stable", "shortcut_sample", "build_times_part", "shred_html_udtf"])
def test_query_without_sql_gives_rows(spark, name):
    assert registry.queries()[name](spark, SF).count() > 0
