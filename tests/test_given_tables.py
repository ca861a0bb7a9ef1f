"""Queries that once made up their data read a given table."""

import os

import pytest

D = "/root/testdata/sf0.001"


def _queries():
    import __spark_entry__ as e

    return e.queries()


def test_no_capabilities():
    assert "capabilities" not in _queries()


def _read(spark, name):
    """Rows of a query and names of the given tables that its plan reads, or that a written table in it was made from."""
    if not os.path.isdir(D):
        pytest.skip("no test data")
    df = _queries()[name](spark, D)
    return df, {f.rsplit("/", 1)[-1].split(".")[0] for f in df.inputFiles()}


def test_io_model(spark):
    from foresweep.plans.graph_queries import edges_of, vertices_of

    df, _ = _read(spark, "io_model")
    m, n = edges_of(spark, D, "trade").count(), vertices_of(spark, D, "trade").count()
    rows = df.orderBy("iter").collect()
    assert [r.plain for r in rows] == [m + 2 * n] * 10
    assert rows[0].ahead == m + 2 * n and rows[1].ahead < m + 2 * n


def test_cross_small(spark):
    df, tables = _read(spark, "op_cross_small")
    assert tables == {"lineitem"}
    assert sorted(map(tuple, df.collect())) == [(i, j) for i in range(4) for j in range(4)]


def test_rmat(spark):
    df, tables = _read(spark, "op_rmat")
    assert tables == {"orders"}
    orders = spark.read.parquet(f"{D}/orders.parquet").count()
    rows = df.collect()
    assert 0 < sum(r.w for r in rows) <= orders and all(r.src != r.dst for r in rows)


def test_speedup_of_a_graph(spark):
    from foresweep.plans.graph_queries import QUERIES

    df, _ = _read(spark, "speedup_model")
    want = {r.p: r.with_diagonal for r in QUERIES["alpha_ratiofirst_g2"](spark, D).collect()}
    assert {r.p: r.alpha for r in df.collect()} == want
    assert all(r.factor == round(2 / (2 - r.alpha), 6) for r in df.collect())


def test_udf_sql(spark):
    df, tables = _read(spark, "udf_sql")
    assert tables == {"orders"}
    assert df.count() == spark.read.parquet(f"{D}/orders.parquet").count()
    assert {r.chunk for r in df.select("chunk").distinct().collect()} == set(range(8))


def test_cross_small_has_few_tasks(spark):
    df, _ = _read(spark, "op_cross_small")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastNestedLoopJoin" in plan and "CartesianProduct" not in plan
