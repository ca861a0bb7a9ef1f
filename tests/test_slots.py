"""States are written over, plans over them are kept, and runs in sessions of their own don't mix."""

import pytest
from pyspark.sql import functions as F

from foresweep.functions import programs as P
from foresweep.operators import baseline, engine, layout, partition


@pytest.fixture(scope="module")
def edges(spark):
    return spark.createDataFrame([(i, (i * k + 1) % 7, float(k)) for i in range(7) for k in (1, 3) if i != (i * k + 1) % 7], "src long, dst long, w double").cache()


@pytest.fixture(scope="module")
def vertices(edges):
    return partition.assign(partition.degrees(edges), "range", 2).cache()


def test_states_are_written_over(edges, vertices, monkeypatch):
    made, grid = [], layout.build(edges, vertices, 2, "fdla")
    append = engine.append_buckets
    monkeypatch.setattr(engine, "append_buckets", lambda *a, **k: made.append(append(*a, **k)) or made[-1])
    got = engine.run(grid, P.rank(), 6).state
    assert len(made) == 4  # the start, two columns, the residual sweep; 10 before
    want = baseline.plain_bsp(edges, vertices, P.rank(), 6).select("id", F.col("x").alias("y"))
    assert got.join(want, "id").where("abs(x - y) < 1e-9").count() == 7


def test_runs_side_by_side(edges, vertices):
    grid = layout.build(edges, vertices, 2, "bsp")
    runs = [lambda g=engine.apart(grid): engine.run(g, P.components(), 9, gate=True, until_stable=True, measured=True) for _ in range(2)]
    got = engine.side_by_side(runs)
    want = engine.run(grid, P.components(), 9, gate=True, until_stable=True, measured=True)
    assert [r.trace for r in got] == [want.trace] * 2
    assert [sorted(map(tuple, r.state.collect())) for r in got] == [sorted(map(tuple, want.state.collect()))] * 2


def test_asynchronous_chunks_take_turns(edges, vertices, monkeypatch):
    made, grid = [], layout.build(edges, vertices, 2, "bsp")
    append = engine.append_buckets
    monkeypatch.setattr(engine, "append_buckets", lambda *a, **k: made.append(append(*a, **k)) or made[-1])
    run = engine.run_async(grid, P.shortest(0), 1)
    assert len(run.trace) > 4 and len(made) <= 5  # the start, two tables a chunk
    want = baseline.plain_bsp(edges, vertices, P.shortest(0), 7)
    assert sorted(map(tuple, run.state.collect())) == sorted(map(tuple, want.collect()))
