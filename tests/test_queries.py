"""Every registered query with SQL gives the rows of its SQL on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from rulestep import queries as mining
from rulestep.sources.catalog import TABLES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        p = f"{SF}/{t}.parquet"
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


@pytest.mark.parametrize("name", sorted(mining.SQL))
def test_query_equals_its_sql(spark, con, name):
    if mining.SQL[name] is None:
        pytest.skip("no SQL")
    df = mining.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(map(str, r)) for r in df.select(*cols).collect())
    rel = con.execute(mining.SQL[name])
    names = [d[0] for d in rel.description]
    assert sorted(names) == cols
    want = sorted(tuple(str(r[names.index(c)]) for c in cols) for r in rel.fetchall())
    assert got == want


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["rhs", "x", "supp", "xsupp"] and df.count() == 6


def test_registry():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert all(v for v in entry.oracle_sql().values())


def test_approximate_count_is_close(spark):
    from rulestep.functions import ops
    from rulestep.sources.catalog import table

    e = table(spark, SF, "events")
    exact = e.select("user_id").distinct().count()
    assert abs(ops.approx_distinct(e, "user_id").first().n - exact) <= 0.06 * exact
    q = ops.quantiles(table(spark, SF, "orders"), "o_totalprice", [0.5], exact=False).first().q50
    assert abs(q - ops.quantiles(table(spark, SF, "orders"), "o_totalprice", [0.5]).first().q50) < 0.02 * q


def test_neighbours_by_hand(spark):
    from rulestep.operators import summary

    made = spark.createDataFrame([(1, 2, 1 | 32, 2), (4, 3, 1 | 8 | 128, 3), (2, 0, 0, 3)], "rhs int, level int, x bigint, k int")
    got = {(r.rhs, ",".join(map(str, summary._pids(r.x)))) for r in summary.neighbours(made, mining.GEO).collect()}
    space, want = mining.GEO, set()
    for rhs, x, k in ((1, 1 | 32, 2), (4, 1 | 8 | 128, 3)):
        for p in summary._predecessors(x, k):
            want |= {(rhs, p | 1 << q) for q in space.pools[rhs] if not p >> q & 1}
    want.add((2, 0))
    assert got == {(r, ",".join(map(str, summary._pids(x)))) for r, x in want}


def test_neighbours_of_a_given_table(spark, tmp_path):
    """Other events, other anchors: the rows depend on what is read, and hold every open node."""
    from pyspark.sql import functions as F

    spark.read.parquet(f"{SF}/events.parquet").where("event_type = 'purchase'").withColumn("value", F.lit(1.0)).write.parquet(str(tmp_path / "events.parquet"))
    rows = lambda d: {tuple(r) for r in mining.neighbours(spark, str(d)).select("rhs", "level", "x").collect()}
    assert rows(SF) != rows(tmp_path)
    st = mining._mine(spark, SF, "click", mining.CLICK, 0.0001, 0.95)
    opened = st.nodes.where((F.col("supp") >= st.thresholds.sigma) & (F.col("conf") < 950_000) & (F.col("m") < 950_000)).select("rhs", "level", mining.pid_list(F.col("x"), 5))
    assert {tuple(r) for r in opened.collect()} <= rows(SF)


def test_filters_and_columns_reach_the_scan(spark):
    from rulestep.functions import ops

    df = ops.read(spark, f"{SF}/lineitem.parquet", where="l_quantity >= 30", columns=["l_orderkey"])
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(l_quantity,30.0)" in plan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in plan


def test_sample_is_stable(spark):
    from rulestep.functions import ops
    from rulestep.sources.catalog import table

    o = table(spark, SF, "orders")
    a = {r[0] for r in ops.sample_rows(o, "o_orderkey", (1, 4)).select("o_orderkey").collect()}
    b = {r[0] for r in ops.sample_rows(o.repartition(7), "o_orderkey", (1, 4)).select("o_orderkey").collect()}
    assert a == b and 0.15 < len(a) / o.count() < 0.35


def test_line_keys_count_the_whole_relation(spark, con):
    from collections import Counter

    from rulestep.sources import catalog

    rows = con.execute(f"SELECT nation, status, returnflag, late FROM ({catalog.LINE_SQL})").fetchall()
    assert len(rows) == con.execute("SELECT count(*) FROM lineitem").fetchone()[0]
    assert mining.line_keys(spark, SF).first().n == sum(w * (w - 1) for w in Counter(rows).values())
