"""Every registered query with SQL against DuckDB on the smallest tables."""

import glob

import duckdb
import pytest

from pathviews.queries import ORACLE_SQL, QUERIES


@pytest.fixture(scope="module")
def tables(small):
    con = duckdb.connect()
    for f in glob.glob(f"{small}/*.parquet"):
        con.sql(f"CREATE VIEW {f.split('/')[-1][:-8]} AS SELECT * FROM '{f}'")
    return con


def normal(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    show = lambda x: None if x is None else round(x, 6) if isinstance(x, float) else str(x)
    return sorted((tuple(show(r[i]) for i in order) for r in rows), key=repr)


#: One of each kind here; the driver compares them all on a larger scale.
CHOSEN = [n for n in ORACLE_SQL if n.startswith(("m", "b0", "w0", "w13", "e01", "e02", "e11", "k01", "k05", "j0", "g0", "t01", "f0", "u0", "z03"))]


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, small, tables, name):
    got = QUERIES[name](spark, small)
    want = tables.sql(ORACLE_SQL[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert normal(got.collect(), got.columns) == normal(want.fetchall(), want.columns)


@pytest.mark.parametrize("name", [n for n in ORACLE_SQL if n.startswith(("a0", "a10", "b01"))])
def test_automata_run_over_a_given_table(spark, small, tables, name):
    got = QUERIES[name](spark, small)
    assert "events.parquet" in " ".join(got.inputFiles()) or any("step-" in f for f in got.inputFiles())
    want = tables.sql(ORACLE_SQL[name])
    assert normal(got.collect(), got.columns) == normal(want.fetchall(), want.columns)
