"""Grid layouts: edges in blocks (dst_chunk, src_chunk), once in full and once per residual.

depth of an edge: how many iterations ahead its contribution can be made during a full sweep.
Layout 0 has all edges; layout r has those with depth < r, which sweep r of a cycle must still read.

A row holds the edges of one source in one block as arrays (some thousand at most, larger lists are in
pieces), so that a sweep meets the source's value once a row. Blocks are cut into hash buckets of the source, like
the states they are joined with, and no edge is ever shuffled. Sources with a quarter of a bucket's mean share of all
edges or more (there are at most four a bucket) are apart: their pieces are spread over all buckets, and
the values of these few vertices are broadcast."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.tables import append_buckets, drop_table, saved, scratch_size, table_path


PARTS = ("layout", "dst_chunk", "src_chunk", "hub")
PIECE = 4096  # mean edges in a row of a source with more
BUCKET = 1 << 18  # edges that are worth a bucket: each costs a task and a file in every column
FULL = 1 << 22  # edges that a bucket may hold, where there are two buckets for each core


@dataclass
class Grid:
    table: str  # all layouts, parted by layout, dst_chunk, src_chunk, hub and bucketed by k
    vertices: DataFrame  # with level and hub
    P: int
    mode: str
    distance: int
    buckets: int
    payload: tuple[str, ...]
    rows: dict  # (layout, dst_chunk, src_chunk, hub) -> (edges, rows): at most 2 * P * P * distance pairs
    primary: str | None = None  # another table for layout 0

    def read(self, layout: int, dst: int | None = None, srcs: list[int] | None = None, hub: bool | None = None) -> DataFrame:
        """Rows (k, src, depth, dst array, payload arrays ..) of some blocks; the conditions prune folders."""
        e = self.vertices.sparkSession.table(self.primary if self.primary and layout == 0 else self.table).where(F.col("layout") == layout)
        if dst is not None:
            e = e.where(F.col("dst_chunk") == dst)
        if hub is not None:
            e = e.where(F.col("hub") == hub)
        return e if srcs is None else e.where(F.col("src_chunk").isin(srcs)) if srcs else e.where("false")

    def block(self, layout: int, dst: int | None = None, srcs: list[int] | None = None) -> DataFrame:
        """(src, dst, depth, payload .., dst_chunk, src_chunk): an edge a row."""
        e = self.read(layout, dst, srcs).select(F.coalesce("src", "k").alias("src"), "depth", "dst_chunk", "src_chunk", F.explode(F.arrays_zip("dst", *self.payload)).alias("e"))
        return e.select("src", "e.dst", "depth", *(f"e.{c}" for c in self.payload), "dst_chunk", "src_chunk")

    def part(self, layout: int, dst: int | None, srcs: list[int] | None, hub: bool, columns: tuple[str, ...] = ()) -> DataFrame:
        """(src, dst array, the named columns): src is the bucket key itself where the source isn't a hub."""
        return self.read(layout, dst, srcs, hub).select("src" if hub else F.col("k").alias("src"), "dst", *columns)

    def _some(self, layout, dst, srcs, hub):
        return [n for (r, d, s, h), n in self.rows.items() if r == layout and (dst is None or d == dst) and (srcs is None or s in srcs) and (hub is None or h == hub)]

    def count(self, layout: int, dst: int | None = None, srcs=None, hub: bool | None = None) -> int:
        """Edges of some blocks."""
        return sum(n for n, _ in self._some(layout, dst, srcs, hub))

    def size(self, layout: int, dst: int | None = None, srcs=None) -> tuple[int, int]:
        """Edges and rows of some blocks."""
        some = self._some(layout, dst, srcs, None)
        return sum(n for n, _ in some), sum(n for _, n in some)

    def sources(self, layout: int, dst: int) -> list[int]:
        """Chunks that have a block in this column."""
        return sorted({s for (r, d, s, _) in self.rows if r == layout and d == dst})

    def blocks(self, layout: int, dst: int | None = None, srcs=None) -> int:
        return len({(d, s) for (r, d, s, _) in self.rows if r == layout and (dst is None or d == dst) and (srcs is None or s in srcs)})

    def bytes(self) -> dict[int, int]:
        """Size of each layout on disk."""
        return {r: scratch_size(self.vertices.sparkSession, f"{table_path(self.table)}/layout={r}") for r in sorted({k[0] for k in self.rows})}

    def drop(self) -> None:
        drop_table(self.vertices.sparkSession, self.table)


def manifest(spark, table: str) -> dict:
    found = spark.table(table).groupBy(*PARTS).agg(F.sum(F.size("dst")).alias("n"), F.count("*").alias("rows"))
    return {(r.layout, r.dst_chunk, r.src_chunk, r.hub): (r.n, r.rows) for r in found.collect()}


def with_chunks(edges: DataFrame, vertices: DataFrame, more: tuple[str, ...] = ()) -> DataFrame:
    """Edges beside the chunks of their ends, and `more` columns of their sources."""
    at_dst = edges.join(vertices.select(F.col("id").alias("dst"), F.col("chunk").alias("dst_chunk")), "dst")
    return at_dst.join(vertices.select(F.col("id").alias("src"), F.col("chunk").alias("src_chunk"), *more), "src")


def allowed(mode: str) -> Column:
    """Edges whose source is final before their target's column is left."""
    if mode in ("fla", "strict"):
        return F.col("src_chunk") < F.col("dst_chunk")
    if mode == "fdla":
        return F.col("src_chunk") <= F.col("dst_chunk")
    if mode == "bsp":
        return F.lit(False)
    raise ValueError(f"unknown mode {mode}")


def levels(edges_ch: DataFrame, vertices: DataFrame, max_d: int, mode: str) -> DataFrame:
    """(id, level) with level up to max_d - 1: the greatest fixpoint of level(v) = min over in-edges of depth."""
    K = max_d - 1
    e = edges_ch.select("src", "dst", allowed(mode).alias("ok"))
    level = vertices.select("id", F.lit(K).alias("level"))
    for _ in range(K):
        low = e.join(level.select(F.col("id").alias("src"), "level"), "src").groupBy("dst").agg(F.min(F.when(F.col("ok"), F.least(F.lit(K), 1 + F.col("level"))).otherwise(0)).alias("l"))
        level = saved(vertices.select("id").join(low, F.col("id") == F.col("dst"), "left").select("id", F.coalesce("l", F.lit(K)).alias("level")), "levels")
    return level


def edge_depth(edges_ch: DataFrame, vertices: DataFrame, mode: str, distance: int) -> DataFrame:
    """edges with depth; in strict mode only the edges of vertices that are wholly computable ahead count."""
    if mode == "strict":
        ok = edges_ch.groupBy("dst").agg(F.bool_and(allowed(mode)).alias("_all"))
        return edges_ch.join(ok, "dst").withColumn("depth", F.when(F.col("_all"), 1).otherwise(0)).drop("_all")
    if distance <= 2 or mode == "bsp":
        return edges_ch.withColumn("depth", F.when(allowed(mode), 1).otherwise(0))
    level = levels(edges_ch, vertices, distance, mode)
    return edges_ch.join(level.select(F.col("id").alias("src"), "level"), "src").withColumn("depth", F.when(allowed(mode), F.least(F.lit(distance - 1), 1 + F.col("level"))).otherwise(0)).drop("level")


def bucket_count(spark, edges: int) -> int:
    """A bucket for every BUCKET edges as long as there are fewer than two for each core, then one for every FULL edges; at most as
    many as the session has shuffle partitions. The fewer there are, the more of a target's parts meet before the shuffle."""
    enough = max(2 * spark.sparkContext.defaultParallelism, -(-edges // FULL))
    return max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-edges // BUCKET), enough))


def build(edges: DataFrame, vertices: DataFrame, P: int, mode: str = "fdla", distance: int = 2, payload: tuple[str, ...] = ("w",), buckets: int | None = None) -> Grid:
    """Write all layouts; the block counts form the manifest."""
    spark = edges.sparkSession
    degrees = vertices if "out_deg" in vertices.columns else vertices.join(edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("out_deg")), "id", "left").na.fill(0, ["out_deg"])
    total = degrees.agg(F.sum("out_deg").alias("m")).first().m or 0
    buckets = buckets or bucket_count(spark, total)
    hub = (F.col("out_deg") > 1) & (F.col("out_deg") * 4 * buckets >= total)
    v = degrees.withColumn("hub", hub)
    if distance > 2:
        v = v.join(levels(with_chunks(edges, vertices), vertices, distance, mode), "id")
    elif "level" not in v.columns:
        v = v.withColumn("level", F.lit(0))
    v = saved(v, "vertices")
    e = edge_depth(with_chunks(edges, v.withColumn("_n", F.ceil(F.col("out_deg") / PIECE)), ("hub", "_n")), v, mode, distance)
    e = e.withColumn("_i", F.when(F.col("_n") > 1, F.pmod(F.xxhash64("dst"), F.col("_n"))).otherwise(0))
    layouts = [0] if mode == "bsp" else list(range(distance))
    # a key of some pieces for hubs, else the source: rows of a list gather where they will lie
    e = e.withColumn("k", F.when(F.col("hub"), F.xxhash64("src", "_i")).otherwise(F.col("src"))).repartition(buckets, "k")
    lists = e.groupBy("k", "src", "_i", "depth", "dst_chunk", "src_chunk", "hub").agg(F.collect_list(F.struct("dst", *payload)).alias("e"))
    lists = lists.withColumn("layout", F.explode(F.array(*(F.lit(r) for r in layouts)))).where((F.col("layout") == 0) | (F.col("depth") < F.col("layout")))
    table = append_buckets(lists.select("k", F.when(F.col("hub"), F.col("src")).alias("src"), "depth", *(F.col(f"e.{c}").alias(c) for c in ("dst", *payload)), *PARTS), "k", buckets, PARTS, f"edges_{mode}")
    return Grid(table, v, P, mode, distance, buckets, payload, manifest(spark, table))


def transpose(edges: DataFrame) -> DataFrame:
    return edges.withColumnsRenamed({"src": "_d", "dst": "_s"}).withColumnsRenamed({"_s": "src", "_d": "dst"}).select("src", "dst", *[c for c in edges.columns if c not in ("src", "dst")])


def reverse_order(vertices: DataFrame, P: int) -> DataFrame:
    """Chunks in the opposite order: rows of the grid as partitions, each pulling along its in-edges."""
    return vertices.withColumn("chunk", (F.lit(P - 1) - F.col("chunk")).cast("int"))
