"""Every query with SQL gives the SQL's rows; the entry works, also without the llm subpackage."""

import subprocess
import sys

import pytest

import __spark_entry__ as entry
import stx.method_queries  # noqa: F401
from stx.queries import SQL, Q


@pytest.mark.parametrize("name", sorted(Q))
def test_query(name, spark, sf, duck):
    compare(name, spark, sf, duck)


LAYOUTS = ("join_same_grid", "join_same_index", "join_same_repartition", "join_auto", "join_files", "layout_rules", "partition_cover", "block_util", "range_index", "range_dataset", "two_level", "balanced")


@pytest.mark.parametrize("name", sorted(n for n in Q if n.startswith(LAYOUTS)))
def test_layouts_of_more_rows(name, spark):
    """What rests on splitting space, on ten times the rows: denser coordinates, as much nearer neighbours."""
    import duckdb

    sf, c = "/root/testdata/sf0.01", duckdb.connect()
    for t in ("nation", "part", "orders", "lineitem", "events", "documents"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    compare(name, spark, sf, c)


def compare(name, spark, sf, duck):
    a = Q[name](spark, sf).toPandas()
    if name not in SQL:
        assert len(a) > 0
        return
    b = duck.sql(SQL[name]).df()
    assert sorted(a.columns) == sorted(b.columns)
    keys = list(a.columns)
    a, b = (x[keys].sort_values(keys).reset_index(drop=True) for x in (a, b))
    assert len(a) == len(b)
    for c in keys:
        assert ((a[c] == b[c]) | (a[c].isna() & b[c].isna())).all(), c


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["zid", "n"] and df.count() > 0


def test_entry_without_llm():
    code = "import sys; sys.modules['stx.llm'] = None; import __spark_entry__ as e; assert len(e.queries()) > 60 and not any(q.startswith('op') for q in e.queries()); assert e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=entry.__file__.rsplit("/", 1)[0])
