"""Columns that share jobs give the same values, changes and sweeps as a job for each."""

import pytest
from pyspark.sql import functions as F

from foresweep.functions import programs as P
from foresweep.operators import baseline, engine, layout, partition


@pytest.fixture(scope="module")
def edges(spark):
    pairs = {(i, (i * k + 1) % 11) for i in range(11) for k in (1, 3, 4)} | {(0, i) for i in range(1, 11)} | {(11, 3), (12, 11)}
    return spark.createDataFrame([(a, b, float(a + 2 * b + 1)) for a, b in sorted(pairs) if a != b], "src long, dst long, w double").cache()


@pytest.fixture(scope="module")
def vertices(edges):
    return partition.assign(partition.degrees(edges), "range", 3).cache()


def tables(monkeypatch):
    made, append = [], engine.append_buckets
    monkeypatch.setattr(engine, "append_buckets", lambda *a, **k: made.append(append(*a, **k)) or made[-1])
    return made


def rows(df):
    return sorted((r[0], *(x if x is None else round(x, 9) for x in r[1:])) for r in df.collect())


@pytest.mark.parametrize("mode", ["fdla", "fla", "strict"])
@pytest.mark.parametrize("weighted", [False, True])
def test_synchronous(edges, vertices, monkeypatch, mode, weighted):
    grid, made = layout.build(edges, vertices, 3, mode), tables(monkeypatch)
    got = engine.run(grid, P.rank(weighted), 5, together=True)
    assert len(made) == 3  # one for each kind of sweep and one between jobs; with a job for each column one for each
    want = engine.run(grid, P.rank(weighted), 5)
    assert rows(got.state) == rows(want.state) == rows(baseline.plain_bsp(edges, vertices, P.rank(weighted), 5))
    assert got.trace == want.trace
    assert [(t, round(c, 9), n) for t, c, n in got.residuals] == [(t, round(c, 9), n) for t, c, n in want.residuals]


@pytest.mark.parametrize("prog", [P.components(), P.shortest(12)])
def test_gated(edges, vertices, prog):
    grid = layout.build(edges, vertices, 3, "fdla")
    got, want = (engine.run(grid, prog, 20, gate=True, until_stable=True, together=x) for x in (True, False))
    assert rows(got.state) == rows(want.state) and got.trace == want.trace and got.residuals == want.residuals and got.cases == want.cases


def test_stops_at_tolerance(edges, vertices):
    grid = layout.build(edges, vertices, 3, "fdla")
    for tol in (0.05, 0.01):  # one of them after a full sweep, one after a residual sweep, or the like
        got, want = (engine.run(grid, P.rank(), 50, tol=tol, together=x) for x in (True, False))
        assert len(got.residuals) == len(want.residuals) < 50 and rows(got.state) == rows(want.state)


@pytest.mark.parametrize("local", [0, 1, 2])
@pytest.mark.parametrize("order", [None, [2, 0, 1]])
def test_asynchronous(edges, vertices, monkeypatch, local, order):
    grid, made = layout.build(edges, vertices, 3, "bsp"), tables(monkeypatch)
    got = engine.run_async(grid, P.shortest(12), local, order, together=True)
    assert len(made) <= 4  # two states that take turns, and two between jobs; with a job for each step two for each chunk
    want = engine.run_async(grid, P.shortest(12), local, order)
    assert rows(got.state) == rows(want.state) and got.trace == want.trace and got.residuals == want.residuals
