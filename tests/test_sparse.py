"""Only sources with a new value send, and values, changes and reads are those of plain iterations."""

import pytest
from pyspark.sql import functions as F

from foresweep.functions import programs as P
from foresweep.operators import baseline, engine, layout, partition


@pytest.fixture(scope="module")
def edges(spark):
    pairs = {(i, i + 1) for i in range(9)} | {(9, 2), (4, 0), (7, 3), (0, 6)}
    return spark.createDataFrame([(a, b, float(a + 2 * b + 1)) for a, b in sorted(pairs)], "src long, dst long, w double").cache()


@pytest.fixture(scope="module")
def vertices(edges):
    return partition.assign(partition.degrees(edges), "range", 3).cache()


def sent(monkeypatch):
    """Sources that send in each step."""
    seen, parts = [], engine.Sweeper.parts

    def watched(self, *a, **k):
        out = parts(self, *a, **k)
        seen.append(sorted({r.src for p in out for r in p.select("src").collect()}))
        return out

    monkeypatch.setattr(engine.Sweeper, "parts", watched)
    return seen


def test_a_source_sends_once_for_each_value(edges, vertices, monkeypatch):
    grid, seen = layout.build(edges, vertices, 3, "bsp"), sent(monkeypatch)
    monkeypatch.setattr(engine.Sweeper, "again", lambda self, key, over, t, make, slot: make())  # a plan for each step
    run = engine.run(grid, P.hops(0), 20, until_stable=True)
    assert seen[0] == [0] and sorted(x for s in seen for x in s) == list(range(10))  # each vertex is reached once; all 10 sent in each step before
    assert sorted(map(tuple, run.state.collect())) == [(0, 0), (1, 1), (2, 2), (3, 3), (4, 4), (5, 5), (6, 1), (7, 2), (8, 3), (9, 4)]


@pytest.mark.parametrize("prog", [P.hops(0), P.shortest(5), P.components(), P.widest(3)])
def test_all_versions_end_alike(edges, vertices, prog):
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(baseline.plain_bsp(edges, vertices, prog, 12))
    bsp, fdla, far = (layout.build(edges, vertices, 3, m, d) for m, d in (("bsp", 2), ("fdla", 2), ("fdla", 3)))
    runs = [engine.run(g, prog, 30, gate=gate, until_stable=True) for g, gate in ((bsp, False), (bsp, True), (fdla, True), (far, False))]
    assert [[c for _, _, c in r.residuals[:4]] for r in runs] == [[c for _, _, c in runs[0].residuals[:4]]] * 4
    runs += [engine.run_async(bsp, prog, local, order) for local, order in ((0, None), (1, [2, 0, 1]), (-1, None))]
    runs += [baseline.dynamic_shards(g, prog) for g in (bsp, fdla)]
    assert [rows(r.state) for r in runs] == [want] * len(runs)
