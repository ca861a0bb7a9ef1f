"""Shares of edges that can be served ahead, cost models, and comparisons of runs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.programs import Program
from .layout import Grid, allowed, levels, with_chunks
from .partition import chunk_of, degrees, ranked

PS = (4, 16, 64, 256)
BLIND = ("range", "cyclic", "random")  # orderings that look at no degrees


def _share(c):
    return F.coalesce(F.round(F.avg(F.when(c, 1.0).otherwise(0.0)), 6), F.lit(0.0))


def _rows(one: DataFrame, items: list[dict[str, Column | int | str]]) -> DataFrame:
    """One row with many columns as one row for each item."""
    return one.select(F.explode(F.array(*(F.struct(*((F.col(v) if isinstance(v, str) else F.lit(v)).alias(k) for k, v in x.items())) for x in items))).alias("r")).select("r.*")


def alpha(edges_ch: DataFrame, mode: str = "fdla") -> DataFrame:
    return edges_ch.agg(_share(allowed(mode)).alias("alpha"))


def chunked(edges: DataFrame, method: str, Ps=PS, v: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """edges with chunks s.p{P} and d.p{P} of both ends for all P, and the ranked vertices."""
    v = ranked(degrees(edges), method) if v is None else v
    c = v.select("id", F.struct(*(chunk_of(F.col("rank"), F.col("n"), P, method).alias(f"p{P}") for P in Ps)).alias("c"))
    return edges.join(c.select(F.col("id").alias("src"), F.col("c").alias("s")), "src").join(c.select(F.col("id").alias("dst"), F.col("c").alias("d")), "dst"), v


def alpha_sweep(edges: DataFrame, method: str, Ps=PS, v: DataFrame | None = None) -> DataFrame:
    """(p, forward, with_diagonal) for all P in one pass over the edges; v may hold other ranks."""
    e, _ = chunked(edges, method, Ps, v)
    one = e.agg(*(x for P in Ps for x in (_share(F.col(f"s.p{P}") < F.col(f"d.p{P}")).alias(f"f{P}"), _share(F.col(f"s.p{P}") <= F.col(f"d.p{P}")).alias(f"g{P}"))))
    return _rows(one, [{"p": P, "forward": f"f{P}", "with_diagonal": f"g{P}"} for P in Ps])


def strict_sweep(edges: DataFrame, method: str, Ps=PS) -> DataFrame:
    """(p, vertices_share, edges_share) of strict_ahead for all P: one aggregation by target and one over all."""
    e, v = chunked(edges, method, Ps)
    per = e.groupBy("dst").agg(F.count("*").alias("m"), *(F.bool_and(F.col(f"s.p{P}") < F.col(f"d.p{P}")).alias(f"ok{P}") for P in Ps))
    n = v.agg(F.max("n").alias("n"))
    one = per.agg(F.sum("m").alias("m"), *(x for P in Ps for x in (F.count_if(f"ok{P}").alias(f"v{P}"), F.coalesce(F.sum(F.when(F.col(f"ok{P}"), F.col("m"))), F.lit(0)).alias(f"e{P}")))).crossJoin(n)
    one = one.select(*(x for P in Ps for x in (F.round(F.col(f"v{P}") / F.col("n"), 6).alias(f"v{P}"), F.round(F.col(f"e{P}") / F.col("m"), 6).alias(f"e{P}"))))
    return _rows(one, [{"p": P, "vertices_share": f"v{P}", "edges_share": f"e{P}"} for P in Ps])


def strict_ahead(edges_ch: DataFrame, vertices: DataFrame, count_sources: bool = False) -> DataFrame:
    """Shares of vertices whose whole next value is computable ahead, and of the edges this saves."""
    per = edges_ch.groupBy("dst").agg(F.bool_and(allowed("strict")).alias("ok"), F.count("*").alias("m"))
    s = per.agg(F.count_if("ok").alias("v"), F.coalesce(F.sum(F.when(F.col("ok"), F.col("m"))), F.lit(0)).alias("saved"), F.coalesce(F.sum("m"), F.lit(0)).alias("m"))
    n = vertices.agg(F.count("*").alias("n"), F.count_if(F.col("in_deg") == 0).alias("free"))
    more = F.col("free") if count_sources else F.lit(0)
    return s.crossJoin(n).select(F.round((F.col("v") + more) / F.col("n"), 6).alias("vertices_share"), F.round(F.col("saved") / F.col("m"), 6).alias("edges_share"))


def alpha_by_distance(edges_ch: DataFrame, vertices: DataFrame, max_d: int = 4, mode: str = "fla") -> DataFrame:
    """(d, share): edges that contribute at distance d or more."""
    level = levels(edges_ch, vertices, max_d, mode)
    e = edges_ch.join(level.select(F.col("id").alias("src"), "level"), "src").withColumn("depth", F.when(allowed(mode), F.least(F.lit(max_d - 1), 1 + F.col("level"))).otherwise(0))
    one = e.agg(*(_share(F.col("depth") >= d - 1).alias(f"d{d}") for d in range(2, max_d + 1)))
    return _rows(one, [{"d": d, "share": f"d{d}"} for d in range(2, max_d + 1)])


def distance_ranges(edges: DataFrame, Ps=(16, 64, 256), max_d: int = 4, mode: str = "fla", methods=BLIND) -> DataFrame:
    """(d, low, high): least and largest share at distance d or more over orderings and numbers of chunks.

    All settings of an ordering go through together: a level for each P is one column, so that max_d - 1 rounds
    over the edges serve them all."""
    out, K = None, max_d - 1
    for method in methods:
        e, v = chunked(edges, method, Ps)
        e = e.select("src", "dst", *((F.col(f"s.p{P}") < F.col(f"d.p{P}") if mode == "fla" else F.col(f"s.p{P}") <= F.col(f"d.p{P}")).alias(f"o{P}") for P in Ps))
        level = v.select("id", *(F.lit(K).alias(f"l{P}") for P in Ps))
        for _ in range(K):
            near = e.join(level.withColumnRenamed("id", "src"), "src").groupBy("dst").agg(*(F.min(F.when(F.col(f"o{P}"), F.least(F.lit(K), 1 + F.col(f"l{P}"))).otherwise(0)).alias(f"l{P}") for P in Ps))
            level = saved_levels(v, near, Ps, K)
        e = e.join(level.withColumnRenamed("id", "src"), "src")
        one = e.agg(*(_share(F.col(f"o{P}") & (F.least(F.lit(K), 1 + F.col(f"l{P}")) >= d - 1)).alias(f"s{P}_{d}") for P in Ps for d in range(2, max_d + 1)))
        rows = _rows(one, [{"d": d, "p": P, "share": f"s{P}_{d}"} for P in Ps for d in range(2, max_d + 1)])
        out = rows if out is None else out.union(rows)
    return out.groupBy("d").agg(F.min("share").alias("low"), F.max("share").alias("high"))


def saved_levels(v: DataFrame, near: DataFrame, Ps, K: int) -> DataFrame:
    from ..sources.tables import saved

    return saved(v.select("id").join(near, F.col("id") == F.col("dst"), "left").select("id", *(F.coalesce(f"l{P}", F.lit(K)).alias(f"l{P}") for P in Ps)), "levels")


def chunk_load(vertices: DataFrame) -> DataFrame:
    return vertices.groupBy("chunk").agg(F.count("*").alias("vertices"), F.sum("in_deg").alias("in_edges"))


def block_matrix(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    return with_chunks(edges, vertices).groupBy("dst_chunk", "src_chunk").agg(F.count("*").alias("edges"))


def io_model(spark: SparkSession, m: int, n: int, alpha: float, k: int = 2, iters: int = 10) -> DataFrame:
    """Units moved by each iteration: m + k n in a full sweep, (1 - alpha) m + k n in a residual one."""
    t = spark.range(iters).withColumn("iter", (F.col("id") + 1).cast("int"))
    ahead = F.when(F.col("id") % 2 == 0, F.lit(float(m))).otherwise(F.lit((1 - alpha) * m))
    return t.select("iter", F.lit(float(m + k * n)).alias("plain"), (ahead + k * n).alias("ahead"))


def speedup_model(m: float, n: float, alpha: float | Column, k: int = 2) -> float | Column:
    return 2 * (m + k * n) / ((2 - alpha) * m + 2 * k * n)


#: Sequential read bandwidths in MB/s of 1 to 4 drives.
DRIVES = {"hdd": (195, 368, 590, 768), "ssd": (1200, 3800, 4100, 3900)}


def bandwidth_model(total_bytes: float, compute_s: float, mb_per_s) -> list[tuple[float, float]]:
    """(bandwidth, seconds) when reads and compute don't overlap."""
    return [(b, total_bytes / (b * 1e6) + compute_s) for b in mb_per_s]


def drive_model(spark: SparkSession, edges: dict[str, float], n: float, edge_bytes: int = 8, vertex_bytes: int = 8, k: int = 2, iters: int = 10, edges_per_s: float = 50e6) -> DataFrame:
    """(drive, drives, version, seconds, speedup) for versions whose cycle of two iterations reads `edges[version]`
    edges: the published drives' bandwidths, and a compute time that every version has alike. speedup: over 'bsp'."""
    rows = []
    for drive, speeds in DRIVES.items():
        compute = edges["bsp"] * iters / 2 / edges_per_s
        took = {v: [s for _, s in bandwidth_model(iters / 2 * (m * edge_bytes + 2 * k * n * vertex_bytes), compute, speeds)] for v, m in edges.items()}
        rows += [(drive, i + 1, v, float(took[v][i]), float(took["bsp"][i] / took[v][i])) for v in edges for i in range(len(speeds))]
    return spark.createDataFrame(rows, "drive string, drives int, version string, seconds double, speedup double")


def sync_error(a: DataFrame, b: DataFrame, fields=("x",)) -> DataFrame:
    """Largest absolute difference of two states by id; a missing row or a null on one side counts as infinite."""
    j = a.alias("a").join(b.alias("b"), "id", "full_outer")
    worst = F.greatest(*(F.when(F.col(f"a.{f}").eqNullSafe(F.col(f"b.{f}")), 0.0).otherwise(F.coalesce(F.abs(F.col(f"a.{f}") - F.col(f"b.{f}")), F.lit(float("inf")))) for f in fields), F.lit(0.0))
    return j.agg(F.coalesce(F.max(worst), F.lit(0.0)).alias("max_error"))


def check_history(history: list[DataFrame], edges: DataFrame, vertices: DataFrame, prog: Program, within: float = 1e-9) -> DataFrame:
    """(iter, id) of every value that does not follow from the values of the iteration before along its in-edges:
    empty for a run that keeps the synchronous dependencies. history: states (id, fields) after 0, 1, .. iterations."""
    from .engine import Sweeper

    w = Sweeper(None, prog, vertices)
    first, out = w.start(), None
    base = first.drop(*(f"x_{f}" for f in prog.fields))
    for t in range(1, len(history)):
        was = base.join(history[t - 1].select("id", *(F.col(f).alias(f"x_{f}") for f in prog.fields)), "id")
        m = w.combined([(edges.join(w.source(was), "src"), {"m": (w.x(), t - 1, None)})])
        s = w.beside(was, m, [])
        want = w.applied(w.x(), {k: F.col(f"m_{k}") for k in prog.acc})
        s = s.select("id", *(c.alias(f"w_{f}") for f, c in want.items())).join(history[t], "id", "full_outer")
        off = F.lit(False)
        for f in prog.fields:
            off = off | F.coalesce(F.abs(F.col(f"w_{f}") - F.col(f)) > within, ~F.col(f"w_{f}").eqNullSafe(F.col(f)))
        bad = s.where(off).select(F.lit(t).alias("iter"), "id")
        out = bad if out is None else out.union(bad)
    return out


def accuracy(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """pred(id, cls), truth(id, cls): share that agrees, and rows compared."""
    return pred.select("id", F.col("cls").alias("p")).join(truth, "id").agg(F.round(F.avg(F.when(F.col("p") == F.col("cls"), 1.0).otherwise(0.0)), 6).alias("accuracy"), F.count("*").alias("n"))


def space(grid: Grid) -> float:
    """Rows of all layouts over rows of the full one."""
    return sum(n for n, _ in grid.rows.values()) / max(1, grid.count(0))


def space_bytes(grid: Grid) -> float:
    """Bytes of all layouts over bytes of the full one, as written."""
    by = grid.bytes()
    return sum(by.values()) / max(1, by.get(0, 0))
