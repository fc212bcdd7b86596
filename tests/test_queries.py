"""Every registered query of the document engine against its DuckDB SQL."""

import os

import duckdb
import pytest

from docrel.operators import io_queries, surface
from docrel.workloads import queries as workloads

Q = {**workloads.QUERIES, **surface.QUERIES, **io_queries.QUERIES}
O = {**workloads.ORACLES, **surface.ORACLES, **io_queries.ORACLES}  # noqa: E741
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf):
    con = duckdb.connect()
    con.sql("SET TimeZone='UTC'")
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return con


def norm(v):
    if v is None or v != v:
        return None
    if isinstance(v, (list, tuple)):
        return tuple(map(norm, v))
    return str(v)[:26] if hasattr(v, "isoformat") else v


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


@pytest.mark.parametrize("name", sorted(Q))
def test_query(spark, sf, con, name):
    df = Q[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(norm(r[c]) for c in cols)) for r in df.collect())
    if name not in O:
        return
    r = con.sql(O[name])
    assert cols == sorted(r.columns)
    at = [r.columns.index(c) for c in cols]
    assert got == sorted(repr(tuple(norm(x[i]) for i in at)) for x in r.fetchall())


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_import_needs_no_session():
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; assert e.queries() and e.oracle_sql()"], cwd=root, check=True, timeout=120)


def test_recursion_has_no_row_limit(spark, sf, con):
    before = spark.conf.get("spark.sql.cteRecursionRowLimit")
    try:
        spark.conf.set("spark.sql.cteRecursionRowLimit", "50")
        got = sorted(map(tuple, Q["cte_recursive"](spark, sf).collect()))
        assert len(got) > 50 and got == sorted(con.sql(O["cte_recursive"]).fetchall())
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", before)
