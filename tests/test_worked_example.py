"""The six-vertex example: shares, layouts, values and reads known by hand."""

import pytest
from pyspark.sql import functions as F

from foresweep.functions import programs as P
from foresweep.operators import baseline, engine, layout, measure, partition

PAIRS = "0>1 0>2 0>3 0>5 1>3 1>4 2>0 2>4 2>5 3>1 3>5 4>0 4>2 4>5 5>1 5>2"
FIRST = [0.716667, 1.2125, 1.070833, 0.7875, 0.858333, 1.354167]
THIRD = [0.742088, 1.148529, 1.075516, 0.813339, 0.982931, 1.237597]
TENTH = [0.733805, 1.170738, 1.101095, 0.803554, 0.959632, 1.231176]


@pytest.fixture(scope="module")
def edges(spark):
    return spark.createDataFrame([(*map(int, p.split(">")), 1.0) for p in PAIRS.split()], "src long, dst long, w double").cache()


@pytest.fixture(scope="module")
def vertices(edges):
    return partition.assign(partition.degrees(edges), "range", 3).cache()


def values(df, field="x"):
    return [round(r[field], 6) for r in df.orderBy("id").collect()]


def test_degrees(edges):
    rows = partition.degrees(edges).orderBy("id").collect()
    assert [r.out_deg for r in rows] == [4, 2, 3, 2, 3, 2]
    assert [r.in_deg for r in rows] == [2, 3, 3, 2, 2, 4]


@pytest.mark.parametrize(
    "method, chunks, forward, diagonal",
    [("range", "001122", 8, 10), ("cyclic", "012012", 7, 11), ("outfirst", "010212", 7, 11), ("inlast", "012012", 7, 11), ("ratiofirst", "021102", 9, 11)],
)
def test_orderings(edges, method, chunks, forward, diagonal):
    v = partition.assign(partition.degrees(edges), method, 3)
    assert "".join(str(r.chunk) for r in v.orderBy("id").collect()) == chunks
    e = layout.with_chunks(edges, v)
    assert e.where("src_chunk < dst_chunk").count() == forward
    assert e.where("src_chunk <= dst_chunk").count() == diagonal


def test_strict_and_distance(edges, vertices):
    e = layout.with_chunks(edges, vertices)
    r = measure.strict_ahead(e, vertices).first()
    assert (r.vertices_share, r.edges_share) == (round(2 / 6, 6), 0.25)
    deep = {(x.src, x.dst) for x in layout.edge_depth(e, vertices, "fla", 3).where("depth >= 2").collect()}
    assert deep == {(3, 5)}


@pytest.mark.parametrize("mode, reads", [("bsp", 160), ("fla", 120), ("fdla", 110), ("strict", 140)])
def test_rank(edges, vertices, mode, reads):
    r = engine.run(layout.build(edges, vertices, 3, mode), P.rank(), 10, history=True, measured=True)
    assert values(r.state) == TENTH
    assert values(r.history[0][1]) == FIRST
    assert values(r.history[2][1]) == THIRD
    assert sum(x[4] for x in r.trace) == reads
    assert [round(x[1], 6) for x in r.residuals[:3]] == [0.2125, 0.063553, 0.037909]


@pytest.mark.parametrize("mode", ["fla", "fdla"])
def test_distance_three(edges, vertices, mode):
    r = engine.run(layout.build(edges, vertices, 3, mode, 3), P.rank(), 4, history=True)
    assert values(r.history[0][1]) == FIRST
    assert values(r.history[2][1]) == THIRD


def test_layouts(edges, vertices):
    g = layout.build(edges, vertices, 3, "fla")
    full, left = g.block(0).select("src", "dst"), g.block(1).select("src", "dst")
    assert left.count() == 8
    assert left.exceptAll(full).count() == 0
    assert full.exceptAll(left).join(g.block(0).where("depth = 1"), ["src", "dst"]).count() == 8
    assert measure.space(g) == 1.5


def test_select_programs(edges, vertices):
    for prog in (P.shortest(0), P.widest(0)):
        want = values(baseline.plain_bsp(edges, vertices, prog, 6), "d")
        gated = engine.run(layout.build(edges, vertices, 3, "fdla"), prog, 10, gate=True, until_stable=True)
        assert values(gated.state, "d") == want
        loose = engine.run_async(layout.build(edges, vertices, 3, "bsp"), prog, -1)
        assert values(loose.state, "d") == want


def test_other_baselines(edges, vertices):
    want = values(baseline.plain_bsp(edges, vertices, P.rank(), 3))
    assert values(baseline.edge_updates(edges, vertices, P.rank(), 3).state) == want
    assert values(baseline.edge_values(edges, vertices, P.rank(), 3).state) == want
    dyn = baseline.dynamic_shards(layout.build(edges, vertices, 3, "bsp"), P.delta_rank(), 3)
    assert values(dyn.state, "r") == want


def test_mass_and_refusals(edges, vertices):
    g = layout.build(edges, vertices, 3, "fdla")
    assert engine.run(g, P.dispersion(), 5).state.agg(F.sum("x")).first()[0] == pytest.approx(1.0)
    with pytest.raises(ValueError):
        engine.run(g, P.rank(), 2, gate=True)
    with pytest.raises(ValueError):
        engine.run_async(g, P.rank())


def test_capacity(edges):
    d = partition.degrees(edges)
    for cap in (5, 6, 7, 9, 17):
        v = partition.assign(d, "range", cap=cap)
        loads = {r.chunk: r.in_edges for r in measure.chunk_load(v).collect()}
        assert max(loads.values()) < cap and sum(loads.values()) == 16
        assert sorted(loads) == list(range(len(loads)))
        chunks = [r.chunk for r in v.orderBy("rank").collect()]
        assert chunks == sorted(chunks)
    with pytest.raises(ValueError):
        partition.assign(d, "range", cap=4)


def test_buckets_and_objective(edges):
    v = partition.bucketed(partition.degrees(edges), "ratiofirst", 3)
    assert v.count() == 6
    share, chunks = partition.best(edges, 3)
    e = edges.collect()
    assert share == sum(chunks[r.src] < chunks[r.dst] for r in e) / 16 >= 9 / 16


def test_history_and_its_check(edges, vertices):
    states = baseline.plain_history(edges, vertices, P.rank(), 3)
    assert measure.check_history(states, edges, vertices, P.rank()).count() == 0
    states[2] = states[2].withColumn("x", F.when(F.col("id") == 4, F.col("x") + 0.1).otherwise(F.col("x")))
    bad = {tuple(r) for r in measure.check_history(states, edges, vertices, P.rank()).collect()}
    assert (2, 4) in bad and all(t in (2, 3) for t, _ in bad)


@pytest.mark.parametrize("mode", ["bsp", "fdla"])
def test_dynamic_shards(edges, vertices, mode):
    for prog in (P.shortest(0),):
        want = values(baseline.plain_bsp(edges, vertices, prog, 6), "d")
        assert values(baseline.dynamic_shards(layout.build(edges, vertices, 3, mode), prog).state, "d") == want


def test_hubs_apart(edges, vertices):
    g = layout.build(edges, vertices, 3, "fdla", buckets=1)
    assert g.count(0) == 16 and 0 < g.count(0, hub=True) < 16
    assert values(engine.run(g, P.rank(), 10).state) == TENTH
    assert sorted(map(tuple, g.block(0).select("src", "dst").collect())) == sorted((r.src, r.dst) for r in edges.collect())


def test_unfinished_runs_raise(edges, vertices):
    with pytest.raises(engine.NotStable):
        engine.run(layout.build(edges, vertices, 3, "fdla"), P.hops(0), 1, until_stable=True)
    with pytest.raises(engine.NotStable):
        engine.run_async(layout.build(edges, vertices, 3, "bsp"), P.hops(0), max_sweeps=1)


def test_lift(spark, edges):
    from foresweep.sources import graphs

    e = graphs.lift(edges, 5)
    assert e.distinct().count() == 80
    assert {(r.src // 5, r.dst // 5) for r in e.collect()} == {(r.src, r.dst) for r in edges.collect()}
    assert {r.out_deg for r in partition.degrees(e).where("id div 5 = 0").collect()} == {4}


def test_degenerate(spark):
    from foresweep.sources.tables import clean_edges

    e = spark.createDataFrame([(1, 1, 1.0), (1, 2, 1.0), (1, 2, 2.0), (None, 2, 1.0)], "src long, dst long, w double")
    rows = [tuple(r) for r in clean_edges(e).collect()]
    assert rows == [(1, 2, 3.0)]
    empty = clean_edges(e.where("false"))
    assert partition.degrees(empty).count() == 0
    one = clean_edges(e)
    v = partition.assign(partition.degrees(one), "ratiofirst", 4)
    r = engine.run(layout.build(one, v, 4, "fdla"), P.rank(), 2)
    assert values(r.state) == [0.15, 0.2775]


def test_speedup_model():
    assert round(measure.speedup_model(1.0, 0.0, 0.811), 2) == 1.68


def test_capacity_below_a_vertex(edges):
    v = partition.assign(partition.degrees(edges), "range", cap=4, alone=True)
    rows = v.orderBy("rank").collect()
    assert [r.chunk for r in rows] == sorted(r.chunk for r in rows)
    sizes = {r.chunk: (r.vertices, r.in_edges) for r in measure.chunk_load(v).collect()}
    assert sizes[rows[-1].chunk] == (1, 4) and sum(i for _, i in sizes.values()) == 16
    assert all(n == 1 or i < 4 for n, i in sizes.values())
