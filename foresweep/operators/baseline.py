"""What the look-ahead engine is compared with, and dynamic shards with and without look-ahead."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.programs import Program
from ..sources.tables import append_buckets, drop_table, in_buckets, removed, saved
from .engine import NotStable, RunResult, Sweeper, run, run_async
from .layout import PARTS, Grid, manifest
from .meter import Meter


def grid_bsp(grid: Grid, prog: Program, iters: int = 10, gate: bool = False) -> RunResult:
    """One layout, every iteration reads all (active) blocks: a grid built with mode 'bsp'."""
    if grid.mode != "bsp":
        raise ValueError("grid_bsp takes a grid of mode 'bsp'")
    return run(grid, prog, iters, gate=gate)


def plain_bsp(edges: DataFrame, vertices: DataFrame, prog: Program, iters: int = 10) -> DataFrame:
    """Joins and aggregations without any layout: the reference inside Spark."""
    return plain_history(edges, vertices, prog, iters)[-1]


def plain_history(edges: DataFrame, vertices: DataFrame, prog: Program, iters: int = 10) -> list[DataFrame]:
    """States after 0 .. iters iterations of plain_bsp."""
    w = Sweeper(None, prog, vertices)
    state = w.start()
    out = [w.values_of(state)]
    for t in range(iters):
        state, _ = w.plain(state, [edges.join(w.source(state), "src")], t)
        out.append(w.values_of(state))
    return out


def edge_updates(edges: DataFrame, vertices: DataFrame, prog: Program, iters: int = 10) -> RunResult:
    """Writes one update record for each edge and iteration, then aggregates what it wrote."""
    w = Sweeper(None, prog, vertices)
    state, trace, m = w.start(), [], edges.count()
    names = [f"m_{k}" for k in prog.acc]
    for t in range(iters):
        sent = prog.message(w.x(), w.attrs(), w.edge(), t)
        msgs = saved(edges.join(w.source(state), "src").select(F.col("dst").alias("_dst"), *(c.alias(f"m_{k}") for k, c in sent.items())), "updates")
        agg = msgs.groupBy("_dst").agg(*(prog.agg(F.col(c)).alias(c) for c in names))
        state, _ = w.finished(w.beside(state, agg, names))
        removed(w.spark, *(p.rpartition("/")[0] for p in msgs.inputFiles()[:1]))
        w.forget()
        trace.append((t + 1, "edges+updates", -1, 1, 2 * m, 2 * w.n))
    return RunResult(w.values_of(state), trace, [])


def edge_values(edges: DataFrame, vertices: DataFrame, prog: Program, iters: int = 10) -> RunResult:
    """Keeps the source's value on every edge and rewrites all edges in every iteration."""
    w = Sweeper(None, prog, vertices)
    state, trace, m = w.start(), [], edges.count()
    carried = saved(edges.join(w.source(state), "src"), "edge_values")
    for t in range(iters):
        state, _ = w.plain(state, [carried], t)
        old = carried.inputFiles()[:1]
        carried = saved(edges.join(w.source(state), "src"), "edge_values")
        removed(w.spark, *(p.rpartition("/")[0] for p in old))
        w.forget()
        trace.append((t + 1, "edge values", -1, 1, 2 * m, 2 * w.n))
    return RunResult(w.values_of(state), trace, [])


def shard(grid: Grid, live: DataFrame, chunks: list[int]) -> Grid:
    """The grid with a full layout of the edges of live(id) alone; sources lie in `chunks`."""
    e = grid.read(0, None, chunks).withColumn("_s", F.coalesce("src", "k")).join(live.select(F.col("id").alias("_s")).hint("shuffle_hash"), "_s", "left_semi").drop("_s")
    table = append_buckets(e, "k", grid.buckets, PARTS, "edges_live")
    rows = {k: n for k, n in grid.rows.items() if k[0] > 0}
    return replace(grid, primary=table, rows=rows | manifest(e.sparkSession, table))


def dynamic_shards(grid: Grid, prog: Program, iters: int | None = None, shadow_every: int = 3, max_iters: int = 10_000) -> RunResult:
    """Iterations over a shrinking shard of live edges, on a grid of any mode.

    A shadow iteration reads the full layout; then the edges of the sources that it changed become the live
    shard, and the next shadow_every - 1 iterations (or cycles, with look-ahead) read that alone. What a source
    outside of it would send is delayed until the next shadow: select programs send their latest value then, sum
    programs what they have gathered (prog.unsent), so that a sum's single iterations lag behind plain ones wherever
    something was delayed and meet them in the limit. Ends with a shadow that changes nothing, or after `iters`.

    On a grid with look-ahead, full sweeps are dynamic and the residual layout stays as it is; shadows are
    always full sweeps, so that the loading serves both iterations. That takes a select program, since a
    delayed part of a sum would be sent on forward edges only."""
    if not prog.frontier or prog.combine == "sum" and (grid.mode != "bsp" or not prog.unsent):
        raise ValueError("dynamic shards take a frontier program, with look-ahead a select program")
    w = Sweeper(grid, prog)
    if w.D > 2:
        raise ValueError("dynamic shards look ahead to the next iteration only")
    with in_buckets(w.spark, grid.buckets):
        return _dynamic_shards(w, grid, prog, iters, shadow_every, max_iters)


def _dynamic_shards(w: Sweeper, grid: Grid, prog: Program, iters: int | None, shadow_every: int, max_iters: int) -> RunResult:
    w.chunks = True
    state, live, meter = w.start(), None, Meter(w.spark)
    ids, trace, residuals, since, t = None, [], [], shadow_every, 0
    while iters is None or t < iters:
        if t >= max_iters:
            raise NotStable(f"values still change after {max_iters} iterations")
        shadow = since >= shadow_every or live is None
        since = 1 if shadow else since + 1
        w.gather = not shadow  # what changed since the last shadow is sent in the next
        w.grid, old = grid if shadow else live, state
        g, name = w.grid, "shadow" if shadow else "live"
        if w.D == 1:
            state, seen = w.plain(state, w.parts(0, None, None, state), t)
            trace.append((t + 1, name, -1, g.blocks(0), *meter.step(*g.size(0))))
            if not shadow and prog.unsent:
                state, _ = w.put(_gathered(state, old, ids, prog))
                meter.step(0, 0)
            sums = [seen]
        else:
            done, sums = {}, []
            for j in range(g.P):
                done[j], seen = w.column(j, state, done, t, None)
                sums.append(seen)
            trace.append((t + 1, name, -1, g.blocks(0), *meter.step(*g.size(0))))
            after = w.rolled(done)
            state, seen = w.plain(after, w.parts(1, None, None, after), t + 1, 1)
            sums.append(seen)
            trace.append((t + 2, "residual", -1, g.blocks(1), *meter.step(*g.size(1))))
        changed = sum(x.get("changed") or 0 for x in sums)
        t += w.D
        residuals.append((t, float(sum(x.get("delta") or 0.0 for x in sums)) / max(1, w.n), int(changed)))
        if not changed and shadow:
            break
        if not changed:
            since = shadow_every  # all that is left was delayed
        elif shadow:
            new, was = ({f: F.col(f"{k}x_{f}") for f in prog.fields} for k in ("", "o_"))
            before = old.select("id", *(F.col(f"x_{f}").alias(f"o_x_{f}") for f in prog.fields))
            ids = saved(state.join(before.hint("shuffle_hash"), "id").where(prog.changed(new, was)).select("id", "chunk"), "live")
            if live:
                drop_table(w.spark, live.primary)
            chunks = sorted({c for x in sums for c in x.get("chunks") or ()})
            meter.step(0, 0)
            live = shard(grid, ids, chunks)
            trace.append((t, "rewritten", -1, live.blocks(0), meter.step(*grid.size(0, None, chunks))[0], 0))
        w.grid = grid
        w.forget()
    if live:
        drop_table(w.spark, live.primary)
    return RunResult(w.values_of(state), trace, residuals)


def _gathered(state: DataFrame, old: DataFrame, live: DataFrame, prog: Program) -> DataFrame:
    """state, where vertices without live edges add what they couldn't send to what they will."""
    was = old.select("id", *(F.col(f"x_{f}").alias(f"o_{f}") for f in prog.unsent))
    s = state.join(was.hint("shuffle_hash"), "id").join(live.select("id", F.lit(True).alias("_live")).hint("shuffle_hash"), "id", "left")
    return s.withColumns({f"x_{f}": F.when(F.col("_live"), F.col(f"x_{f}")).otherwise(F.col(f"x_{f}") + F.col(f"o_{f}")) for f in prog.unsent}).select(*state.columns)


def multipass_async(grid: Grid, prog: Program) -> RunResult:
    """A loaded column is processed until it stands still."""
    return run_async(grid, prog, local_rounds=-1)


def summary_guided_async(grid: Grid, prog: Program, source: int, each: int = 16) -> RunResult:
    """Starts from the exact solution on a summary: the `each` lightest edges of every block (P * P * each real
    edges, so distances over them are bounds) and processes columns in the order in which the summary reaches them.
    For shortest paths."""
    e = grid.block(0).select("src_chunk", "dst_chunk", "src", "dst", "w")
    rows = [tuple(r) for r in _lightest(e, each).collect()]
    dist, chunk = {source: 0.0}, {}
    for _ in range(len(rows)):
        moved = False
        for i, j, u, v, w in rows:
            chunk[u], chunk[v] = i, j
            if u in dist and dist[u] + w < dist.get(v, float("inf")):
                dist[v] = dist[u] + w
                moved = True
        if not moved:
            break
    near = {}
    for v, d in dist.items():
        if v in chunk:
            near[chunk[v]] = min(near.get(chunk[v], float("inf")), d)
    start = grid.vertices.sparkSession.createDataFrame([(v, float(d)) for v, d in dist.items()], "id long, d double")
    return run_async(grid, prog, order=sorted(range(grid.P), key=lambda j: (near.get(j, float("inf")), j)), start=start)


def _lightest(e: DataFrame, each: int) -> DataFrame:
    """The lightest edges of every block: the largest lists that leave a task have `each` entries."""
    from pyspark.sql.window import Window

    # Spark cuts rank filters within each task before the shuffle
    w = Window.partitionBy("src_chunk", "dst_chunk").orderBy("w", "src", "dst")
    return e.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= each).drop("_r")
