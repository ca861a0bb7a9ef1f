"""Degrees and vertex orderings.

A vertex gets a rank in a total order (key, id) and from it a chunk. Ranks come from a range
partitioning: rows are sorted within ranges, ranges are counted, and only the counts (one row a range)
are summed up on the driver. No step sorts all vertices in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.tables import saved

METHODS = ("range", "cyclic", "random", "outfirst", "inlast", "ratiofirst")


def degrees(edges: DataFrame) -> DataFrame:
    """(id, out_deg, in_deg, out_w, in_w) of every end of an edge, in one shuffle."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i"), F.col("w").alias("ow"), F.lit(0.0).alias("iw")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i"), F.lit(0.0).alias("ow"), F.col("w").alias("iw")))).alias("e"))
    return ends.groupBy(F.col("e.id").alias("id")).agg(F.sum("e.o").alias("out_deg"), F.sum("e.i").alias("in_deg"), F.sum("e.ow").alias("out_w"), F.sum("e.iw").alias("in_w"))


def order_key(method: str, seed: int = 42) -> Column:
    """Ascending sort key; ties go by id. Cyclic keeps the order of ids and deals it out."""
    if method in ("range", "cyclic"):
        return F.lit(0)
    if method == "random":
        return F.md5(F.concat_ws("|", F.col("id").cast("string"), F.lit(str(seed))).cast("binary"))
    if method == "outfirst":
        return -F.col("out_deg")
    if method == "inlast":
        return F.col("in_deg")
    if method == "ratiofirst":  # no in-edges: first; isolated: last
        return F.when(F.col("in_deg") == 0, F.when(F.col("out_deg") > 0, F.lit(-1e300)).otherwise(F.lit(1e300))).otherwise(-F.col("out_deg") / F.col("in_deg"))
    raise ValueError(f"unknown ordering {method}")


def ranked(vertices: DataFrame, method: str = "ratiofirst", seed: int = 42, by: tuple[str, ...] = (), parts: bool = False) -> DataFrame:
    """vertices with rank (0 ..), and n on every row: in the order of a method, or of the columns `by`.
    parts keeps _p, the range of ranks that a row was sorted in."""
    spark = vertices.sparkSession
    v = vertices.withColumn("_k", F.lit(0) if by else order_key(method, seed)).repartitionByRange("_k", *by, "id").sortWithinPartitions("_k", *by, "id")
    v = saved(v.withColumn("_p", F.spark_partition_id()).withColumn("_i", F.monotonically_increasing_id() - F.shiftleft(F.spark_partition_id().cast("long"), 33)), "ranked")
    sizes = sorted((r._p, r.n) for r in v.groupBy("_p").agg(F.count("*").alias("n")).collect())
    first, total = _before(spark, sizes, "_p int, _b long")
    v = v.join(F.broadcast(first), "_p").withColumn("rank", F.col("_b") + F.col("_i")).withColumn("n", F.lit(total).cast("long"))
    return v.drop("_i", "_b", "_k", *(() if parts else ("_p",)))


def _before(spark, sizes: list[tuple], schema: str):
    """What lies before each range, and the total; one row for each task of a range partitioning."""
    before, rows = 0, []
    for p, n in sizes:
        rows.append((p, before))
        before += n
    return spark.createDataFrame(rows, schema), before


def chunk_of(rank: Column, n: Column, P: int, method: str) -> Column:
    return F.pmod(rank, F.lit(P)).cast("int") if method == "cyclic" else F.floor(rank * P / n).cast("int")


def assign(vertices: DataFrame, method: str = "ratiofirst", P: int | None = 8, cap: int | None = None, seed: int = 42, alone: bool = False) -> DataFrame:
    """(id, out_deg, in_deg, out_w, in_w, rank, chunk). With cap instead of P, every chunk has fewer than cap in-edges;
    alone: but for a vertex that has as many or more by itself."""
    if cap is None:
        return ranked(vertices, method, seed).withColumn("chunk", chunk_of(F.col("rank"), F.col("n"), P, method)).drop("n")
    return capped(vertices, cap, method, seed, alone)


def capped(vertices: DataFrame, cap: int, method: str = "ratiofirst", seed: int = 42, alone: bool = False) -> DataFrame:
    """Chunks in the order of ranks, each with fewer than cap in-edges.

    A vertex with half of cap or more is a chunk by itself; the others share chunks that end where the running
    sum of their in-edges reaches the next multiple of half of cap, or where such a vertex stands between. A vertex
    with cap or more in-edges fits into no chunk and raises ValueError; with `alone` it is a chunk by itself, the only kind
    that isn't below cap. Running sums are taken within the ranges that
    ranks were made in, and one sum a range and one key a chunk come to the driver."""
    from pyspark.sql.window import Window

    spark = vertices.sparkSession
    v = ranked(vertices, method, seed, parts=True)
    most = None if alone else v.agg(F.max("in_deg").alias("d")).first().d
    if most is not None and most >= cap:
        raise ValueError(f"a vertex has {most} in-edges, so chunks of fewer than {cap} can't be made")
    half = max(1, (cap + 1) // 2)
    v = v.withColumn("_heavy", (F.col("in_deg") * 2 >= cap).cast("int")).withColumn("_light", F.when(F.col("_heavy") == 0, F.col("in_deg")).otherwise(0))
    sums = v.groupBy("_p").agg(F.sum("_heavy").alias("h"), F.sum("_light").alias("l")).orderBy("_p").collect()
    heavy, _ = _before(spark, [(r._p, r.h) for r in sums], "_p int, _h0 long")
    light, _ = _before(spark, [(r._p, r.l) for r in sums], "_p int, _l0 long")
    inside = Window.partitionBy("_p").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    v = v.join(F.broadcast(heavy), "_p").join(F.broadcast(light), "_p")
    v = v.withColumns({"_h": F.col("_h0") + F.coalesce(F.sum("_heavy").over(inside), F.lit(0)), "_l": F.col("_l0") + F.coalesce(F.sum("_light").over(inside), F.lit(0))})
    v = v.withColumn("_c", F.when(F.col("_heavy") == 1, F.lit(-1)).otherwise(F.floor(F.col("_l") / half)).cast("long"))
    v = saved(v.drop("_p", "_h0", "_l0", "_l", "_light", "n"), "capped")
    keys = sorted((r._h, r._heavy, r._c) for r in v.select("_h", "_heavy", "_c").distinct().collect())
    chunks = spark.createDataFrame([(*k, i) for i, k in enumerate(keys)], "_h long, _heavy int, _c long, chunk int")
    return v.join(F.broadcast(chunks), ["_h", "_heavy", "_c"]).drop("_h", "_heavy", "_c")


def bucketed(vertices: DataFrame, method: str = "ratiofirst", P: int = 8, seed: int = 42, accuracy: int = 100_000) -> DataFrame:
    """vertices with chunk, ordered across chunks only: the bounds are quantiles of the key from one aggregation,
    and no vertex is sorted or moved. Equal keys share a chunk, so that sizes follow the ties."""
    v = vertices.withColumn("_k", order_key(method, seed))
    q = v.agg(F.percentile_approx("_k", [i / P for i in range(1, P)], accuracy).alias("q")).first().q or []
    return v.withColumn("chunk", sum(((F.col("_k") > b).cast("int") for b in q), F.lit(0)).cast("int")).drop("_k")


def best(edges: DataFrame, P: int, diagonal: bool = False, most: int = 8) -> tuple[float, dict]:
    """The largest share of weight on edges served ahead over all ways to put the vertices into P chunks, and one
    such way; by enumeration, for at most `most` vertices."""
    from itertools import product

    rows = edges.select("src", "dst", "w").limit(most * most + 1).collect()
    ids = sorted({x for r in rows for x in (r.src, r.dst)})
    if len(ids) > most or len(rows) > most * most:
        raise ValueError(f"enumeration takes at most {most} vertices")
    total, top = sum(r.w for r in rows) or 1.0, (-1.0, {})
    for chunks in product(range(P), repeat=len(ids)):
        c = dict(zip(ids, chunks))
        got = sum(r.w for r in rows if c[r.src] < c[r.dst] or diagonal and c[r.src] == c[r.dst]) / total
        if got > top[0]:
            top = (got, c)
    return top


ORDER_SQL = {
    "range": "0",
    "cyclic": "0",
    "random": "md5(concat_ws('|', id::VARCHAR, '42'))",
    "outfirst": "-out_deg",
    "inlast": "in_deg",
    "ratiofirst": "CASE WHEN in_deg = 0 THEN CASE WHEN out_deg > 0 THEN -1e300 ELSE 1e300 END ELSE -out_deg / in_deg END",
}


def sql(graph_sql: str, method: str = "ratiofirst", P: int = 8) -> str:
    """CTEs e (edges), v (vertices with chunk) and x (edges with both chunks)."""
    chunk = f"(rank % {P})" if method == "cyclic" else f"floor(rank * {P} / n)"
    return f"""e AS MATERIALIZED ({graph_sql}),
g AS (SELECT id, sum(o)::BIGINT AS out_deg, sum(i)::BIGINT AS in_deg, sum(ow) AS out_w, sum(iw) AS in_w FROM (SELECT src AS id, 1 AS o, 0 AS i, w AS ow, 0 AS iw FROM e UNION ALL SELECT dst, 0, 1, 0, w FROM e) GROUP BY id),
r AS (SELECT *, row_number() OVER (ORDER BY {ORDER_SQL[method]}, id) - 1 AS rank, count(*) OVER () AS n FROM g),
v AS MATERIALIZED (SELECT *, {chunk}::INT AS chunk FROM r),
x AS MATERIALIZED (SELECT e.*, s.chunk AS sc, d.chunk AS dc FROM e JOIN v s ON s.id = e.src JOIN v d ON d.id = e.dst)"""
