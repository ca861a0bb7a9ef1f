"""Near duplicates of vectors by a forest of random-projection trees.

Every tree splits the space recursively at the median of a random projection. A vector closer than
`spill` to the cut goes to both sides, so that near pairs are seldom parted; several trees make what
one tree parts meet in another. Vectors of a leaf are compared with each other in double precision
and only pairs that reach the threshold leave it; each pair counts once over all trees and leaves.

The top of each tree is fitted on a bounded sample of vectors and sent to all tasks; every vector
is routed through it. The rows of each leaf are counted. Leaves over `slice_rows` rows are split on
in rounds: a group per leaf fits a subtree on a sample of the leaf's own rows, and the rows are
routed and counted anew, until all leaves fit or no split parts them (near copies of one vector).
A leaf that nothing parts is dealt out as pairs of blocks, each pair to be compared by itself, so no task
holds more than some `slice_rows` rows; found pairs are handed on while the rest is compared.

Equal vectors form a class and one of them is routed. Vectors that are null, zero, or hold null or
non-finite components, link with nothing and are their own component; vectors of different lengths
never meet. Rows that repeat an id count as one vector if they are equal; a null id gets a null
component.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

SAMPLE, TREES, LEAF, SPILL = 20_000, 4, 600, 0.03


class Tree:
    """Splits of a sample: node i has a direction seed and a cut; its children are 2i + 1 and 2i + 2."""

    def __init__(self, seed: int, sample: np.ndarray, leaf: int, spill: float):
        self.seed, self.spill, self.cuts = seed, spill, {}
        self.cuts.update(self.grown(0, sample, leaf))

    def grown(self, root: int, sample: np.ndarray, leaf: int, part: float = 0.9) -> dict[int, float]:
        """Cuts of the subtree below root; a node that no cut parts, and one too deep for its number, is a leaf."""
        cuts, todo = {}, [(root, sample)] if len(sample) > leaf else []
        while todo:
            node, x = todo.pop()
            p = x @ self.direction(node, x.shape[1])
            cut = float(np.median(p))
            left, right = x[p <= cut + self.spill], x[p > cut - self.spill]
            if max(len(left), len(right)) > part * len(x) or node >= 1 << 61:
                continue
            cuts[node] = cut
            todo += [(2 * node + 1, left)] if len(left) > leaf else []
            todo += [(2 * node + 2, right)] if len(right) > leaf else []
        return cuts

    def direction(self, node: int, dim: int) -> np.ndarray:
        d = np.random.default_rng([self.seed, node % (1 << 32), node >> 32]).standard_normal(dim)
        return d / np.linalg.norm(d)

    def route(self, x: np.ndarray):
        """(row, leaf) of every leaf that a row reaches."""
        rows, nodes = np.arange(len(x)), np.zeros(len(x), np.int64)
        done_r, done_n = [], []
        while len(rows):
            stay = np.array([n not in self.cuts for n in nodes.tolist()])
            done_r.append(rows[stay])
            done_n.append(nodes[stay])
            rows, nodes = rows[~stay], nodes[~stay]
            next_r, next_n = [], []
            for n in np.unique(nodes).tolist():
                r = rows[nodes == n]
                p = x[r] @ self.direction(n, x.shape[1])
                for child, side in ((2 * n + 1, p <= self.cuts[n] + self.spill), (2 * n + 2, p > self.cuts[n] - self.spill)):
                    next_r.append(r[side])
                    next_n.append(np.full(int(side.sum()), child))
            rows, nodes = (np.concatenate(next_r), np.concatenate(next_n)) if next_r else (rows[:0], nodes[:0])
        return np.concatenate(done_r), np.concatenate(done_n)


def compare(ids: np.ndarray, x: np.ndarray, threshold: float, leaf: int, spill: float, rng=None):
    """Pairs within a group that reach the threshold: split on at random while that parts the rows, then block by block."""
    todo, rng = [np.arange(len(ids))], rng or np.random.default_rng(len(ids))
    while todo:
        g = todo.pop()
        if len(g) > leaf:
            d = rng.standard_normal(x.shape[1])
            p = x[g] @ (d / np.linalg.norm(d))
            cut = float(np.median(p))
            left, right = g[p <= cut + spill], g[p > cut - spill]
            if max(len(left), len(right)) <= 0.75 * len(g):
                todo += [left, right]
                continue
        yield from by_block(ids, x, g, g, threshold)


def by_block(ids: np.ndarray, x: np.ndarray, g: np.ndarray, h: np.ndarray, threshold: float):
    """Pairs between the rows g and h, or within g if they are the same."""
    for i in range(0, len(g), 512):
        for j in range(i if g is h else 0, len(h), 512):
            a, b = g[i : i + 512], h[j : j + 512]
            r, c = np.nonzero(x[a] @ x[b].T >= threshold)
            if g is h and i == j:
                r, c = r[r < c], c[r < c]
            u, v = ids[a[r]], ids[b[c]]
            if len(u):
                yield np.minimum(u, v), np.maximum(u, v)


def _units(col: pa.Array) -> np.ndarray:
    """Rows of double-precision unit vectors of one length."""
    x = np.asarray(col.flatten(), np.float64).reshape(len(col), -1)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def usable(v: str):
    return F.coalesce(F.col(v).isNotNull() & (F.size(v) > 0) & F.forall(v, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf"))) & F.exists(v, lambda e: e != 0), F.lit(False))


def dealt(ids: np.ndarray, n: int) -> np.ndarray:
    """A number under n for each id, by a hash."""
    z = ids.astype(np.uint64)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        z = (z ^ (z >> np.uint64(shift))) * np.uint64(factor)
    return ((z ^ (z >> np.uint64(31))) % np.uint64(n)).astype(np.int64)


def leaf_sizes(vectors: DataFrame, forest) -> DataFrame:
    """(tree, leaf, n): the rows that reach each leaf."""

    def count(batches):
        c: Counter = Counter()
        for b in common.slices(batches, 4096):
            x = _units(b.column(1))
            for t, tree in enumerate(forest.value):
                for leaf, n in zip(*np.unique(tree.route(x)[1], return_counts=True)):
                    c[t, int(leaf)] += int(n)
        yield pa.RecordBatch.from_arrays([pa.array([t for t, _ in c], pa.int32()), pa.array([leaf for _, leaf in c], pa.int64()), pa.array(list(c.values()), pa.int64())], ["tree", "leaf", "n"])

    return vectors.mapInArrow(count, "tree int, leaf long, n long").groupBy("tree", "leaf").agg(F.sum("n").alias("n"))


def split_on(vectors: DataFrame, trees: list[Tree], slice_rows: int, sample: int = 4096) -> dict[tuple[int, int], int]:
    """Adds cuts to the trees until no leaf that a cut parts has more than slice_rows rows; the rows of each
    larger leaf, (tree, leaf): n. Only such leaves, and their cuts, come to the driver."""
    spark, whole = vectors.sparkSession, {}
    kind = vectors.schema["v"].dataType.simpleString()
    while True:
        forest = spark.sparkContext.broadcast(trees)
        over = {(r.tree, r.leaf): r.n for r in leaf_sizes(vectors, forest).where(F.col("n") > slice_rows).collect()}
        large = {k: n for k, n in over.items() if k not in whole}
        if not large:
            return over
        sizes = spark.sparkContext.broadcast(large)

        def some(batches):
            """About `sample` rows of each large leaf."""
            for b in common.slices(batches, 4096):
                x, chance = _units(b.column(1)), dealt(b.column(0).to_numpy(), 1 << 24) / (1 << 24)
                for t, tree in enumerate(forest.value):
                    r, leafs = tree.route(x)
                    share = np.array([sample / sizes.value[t, n] if (t, n) in sizes.value else 0 for n in leafs.tolist()])
                    r, leafs = r[chance[r] < share], leafs[chance[r] < share]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(r), t), pa.int32()), pa.array(leafs), b.column(1).take(pa.array(r))], ["tree", "leaf", "v"])

        def fit(key, table):
            t, node = (k.as_py() for k in key)
            x = _units(table.column("v").combine_chunks())
            cuts = forest.value[t].grown(node, x, max(8, int(len(x) * slice_rows / sizes.value[t, node])), 0.75)
            return pa.table({"tree": pa.array([t] * len(cuts), pa.int32()), "node": pa.array(list(cuts), pa.int64()), "cut": pa.array(list(cuts.values()), pa.float64())})

        cuts = vectors.mapInArrow(some, f"tree int, leaf long, v {kind}").groupBy("tree", "leaf").applyInArrow(fit, "tree int, node long, cut double").collect()
        for r in cuts:
            trees[r.tree].cuts[r.node] = r.cut
        whole.update((k, n) for k, n in large.items() if k[1] not in trees[k[0]].cuts)


def near_pairs(vectors: DataFrame, threshold: float = 0.95, trees: int = TREES, leaf: int = LEAF, spill: float = SPILL, sample: int = SAMPLE, slice_rows: int = 8192) -> DataFrame:
    """(a, b) with a < b of distinct usable vectors(vec_id, v) of one length whose cosine reaches the threshold."""
    spark, vectors = vectors.sparkSession, vectors.select("vec_id", "v")
    n = vectors.count()
    fraction = min(1.0, 1.2 * sample / max(1, n))
    some = vectors.select("v").sample(fraction, seed=11).limit(sample).toArrow().column("v").combine_chunks() if n else None
    x = _units(some) if some is not None and len(some) else np.zeros((0, 1))
    # leaves of the sample stand for leaf rows of the whole
    least = max(8, int(leaf * len(x) / max(1, n)))
    made = [Tree(1000 + t, x, least, spill) for t in range(trees)]
    whole = split_on(vectors, made, slice_rows) if n > slice_rows else {}
    forest = spark.sparkContext.broadcast(made)
    # two blocks are as many rows as a leaf
    blocks = spark.sparkContext.broadcast({k: -(-2 * m // slice_rows) for k, m in whole.items()})

    def pieces(t, r, leafs, ids):
        """(row, leaf, i, j, side): rows of a leaf that nothing parts go to every pair of blocks with their own."""
        many = np.array([blocks.value.get((t, k), 1) for k in leafs.tolist()], np.int64)
        one = many == 1
        zero = np.zeros(int(one.sum()), np.int64)
        yield r[one], leafs[one], zero, zero, zero
        for k in np.unique(leafs[~one]).tolist():
            rows, n = r[leafs == k], blocks.value[t, k]
            own = dealt(ids[rows], n)
            for other in range(n):
                yield rows, np.full(len(rows), k), np.minimum(own, other), np.maximum(own, other), (own > other).astype(np.int64)

    def route(batches):
        for b in common.slices(batches, 4096):
            x, ids = _units(b.column(1)), b.column(0).to_numpy()
            for t, tree in enumerate(forest.value):
                for r, leafs, i, j, side in pieces(t, *tree.route(x), ids):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(r), t), pa.int32()), pa.array(leafs), *(pa.array(c, pa.int32()) for c in (i, j, side)), *(b.take(pa.array(r)).columns)], ["tree", "leaf", "i", "j", "side", "vec_id", "v"])

    kind = vectors.schema["v"].dataType.simpleString()
    routed = vectors.mapInArrow(route, f"tree int, leaf long, i int, j int, side int, vec_id long, v {kind}")

    def leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches)
        ids, x = table.column("vec_id").to_numpy(), _units(table.column("v").combine_chunks())
        if table.column("i")[0] == table.column("j")[0]:
            found = compare(ids, x, threshold, leaf, spill)
        else:
            side = table.column("side").to_numpy()
            found = by_block(ids, x, np.flatnonzero(side == 0), np.flatnonzero(side == 1), threshold)
        held, rows = [], 0
        for pair in found:
            held.append(pair)
            rows += len(pair[0])
            if rows >= 100_000:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held)], ["a", "b"])
                held, rows = [], 0
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*held)], ["a", "b"])

    return routed.groupBy("tree", "leaf", "i", "j").applyInArrow(leaves, "a long, b long").distinct()


def near_vectors(vectors: DataFrame, threshold: float = 0.95, id_col: str = "vec_id", vector_col: str = "embedding", **options) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row."""
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).alias("v"))
    rows = rows.withColumn("ok", usable("v") & F.col("vec_id").isNotNull())
    # -0.0 and 0.0 are one component; equal vectors are one class
    key = F.when(F.col("ok"), F.sha2(F.array_join(F.transform("v", lambda e: F.hex(F.encode((e.cast("double") + 0.0).cast("string"), "UTF-8"))), ","), 256))
    rows = common.saved(rows.withColumn("key", key), "vectors")
    classes = common.saved(rows.where("ok").groupBy("key").agg(F.min("vec_id").alias("rep"), F.countDistinct("vec_id").alias("members")), "vector_classes")
    reps = rows.where("ok").join(classes, "key").where("vec_id = rep").dropDuplicates(["vec_id", "key"]).select("vec_id", "v", F.size("v").alias("dim"))
    reps = common.saved(reps, "representatives")
    found = None
    for r in reps.groupBy("dim").count().collect():
        pairs = near_pairs(reps.where(F.col("dim") == r.dim).select("vec_id", "v"), threshold, **options)
        found = pairs if found is None else found.union(pairs)
    if found is None:
        found = vectors.sparkSession.createDataFrame([], "a long, b long")
    pairs = common.saved(found, "near_pairs")
    size = classes.select("rep", "members")
    ends = pairs.select(F.col("a").alias("x"), F.col("b").alias("y")).union(pairs.select("b", "a"))
    far = ends.join(size, ends.y == size.rep).groupBy("x").agg(F.sum("members").alias("links"))
    groups = common.saved(common.components(pairs), "vector_components")
    about = classes.join(far, classes.rep == far.x, "left").join(groups, classes.rep == groups.node, "left").select("key", (F.col("members") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component_id", "rep").alias("component_id"))
    return rows.join(about, "key", "left").select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"), (F.col("vec_id") == F.coalesce("component_id", "vec_id")).alias("kept"))


def op3_forest_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(common.table(spark, sf_dir, "embeddings"))


OP3_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings),
n AS (SELECT vec_id, list_transform(e, lambda x: x / sqrt(list_dot_product(e, e))) AS e FROM v WHERE len(e) > 0 AND list_dot_product(e, e) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM n a JOIN n b ON a.vec_id <> b.vec_id WHERE list_dot_product(a.e, b.e) >= 0.95),
r AS (SELECT vec_id AS a, vec_id AS b FROM v UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT v.vec_id, coalesce(k, 0)::BIGINT AS n_links, c AS component_id, v.vec_id = c AS kept
FROM v JOIN (SELECT a, min(b) AS c FROM r GROUP BY a) q ON q.a = v.vec_id LEFT JOIN (SELECT a, count(*) AS k FROM l GROUP BY a) z ON z.a = v.vec_id
"""
