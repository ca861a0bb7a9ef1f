"""Graphs built from the given tables, each with the SQL that says the same.

Vertex ids are natural keys, not made dense: an ordering ranks them when chunks are assigned."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import window as W

from .tables import clean_edges, load

TYPE = 1_000_000_000  # ids of the trade web: type * TYPE + key, for supplier, part, customer, nation


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """part -> part shipped strictly later in the same order; w: quantity of the earlier line."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate", "l_quantity")
    a, b = li.alias("a"), li.alias("b")
    e = a.join(b, (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_shipdate") < F.col("b.l_shipdate")))
    return clean_edges(e.select(F.col("a.l_partkey").alias("src"), F.col("b.l_partkey").alias("dst"), F.col("a.l_quantity").alias("w")))


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """supplier -> part -> customer -> nation -> supplier."""
    li, o = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    s, c = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "customer")
    key = lambda kind, col: (F.lit(kind * TYPE) + F.col(col)).cast("long")
    sp = li.select(key(0, "l_suppkey").alias("src"), key(1, "l_partkey").alias("dst"), F.lit(1.0).alias("w"))
    pc = li.join(o, li.l_orderkey == o.o_orderkey).select(key(1, "l_partkey").alias("src"), key(2, "o_custkey").alias("dst"), F.col("l_quantity").cast("double").alias("w"))
    cn = c.select(key(2, "c_custkey").alias("src"), key(3, "c_nationkey").alias("dst"), F.lit(1.0).alias("w"))
    ns = s.select(key(3, "s_nationkey").alias("src"), key(0, "s_suppkey").alias("dst"), F.lit(1.0).alias("w"))
    return clean_edges(sp.union(pc).union(cn).union(ns))


def handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user -> user of the next event of the same type; w: count. Events of a type meet their successors within a day;
    a day's last event meets the first one of the next day that has any, of which there is one row a type and day."""
    e = load(spark, sf_dir, "events").select("event_type", "ts", "event_id", "user_id", F.date_trunc("day", "ts").alias("day"))
    inside = W.Window.partitionBy("event_type", "day").orderBy("ts", "event_id")
    e = e.withColumn("next", F.lead(F.struct("user_id")).over(inside))
    firsts = e.groupBy("event_type", "day").agg(F.min_by(F.struct("user_id"), F.struct("ts", "event_id")).alias("first"))
    firsts = firsts.withColumn("follows", F.lead("first").over(W.Window.partitionBy("event_type").orderBy("day"))).select("event_type", "day", "follows")
    last = e.where("next is null").join(firsts, ["event_type", "day"]).select("user_id", F.col("follows.user_id").alias("dst"))
    pairs = e.where("next is not null").select("user_id", F.col("next.user_id").alias("dst")).union(last)
    return clean_edges(pairs.select(F.col("user_id").alias("src"), "dst", F.lit(1.0).alias("w")))


def word_id(c):
    """48 bits of the word's MD5: ids without a global dictionary."""
    return F.conv(F.substring(F.md5(c.cast("binary")), 1, 12), 16, 10).cast("long")


def wordflow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """word -> next word in English documents; w: count."""
    d = load(spark, sf_dir, "documents").where("lang = 'en'").select("doc_id", F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)")).alias("t"))
    pairs = d.where(F.size("t") > 1).select(F.explode(F.zip_with(F.slice("t", 1, F.size("t") - 1), F.slice("t", 2, F.size("t") - 1), lambda a, b: F.struct(a.alias("a"), b.alias("b")))).alias("p"))
    pairs = pairs.groupBy("p.a", "p.b").agg(F.count("*").cast("double").alias("w"))  # so that each pair of words is hashed once
    one = pairs.select(F.explode(F.array(F.struct(word_id(F.col("a")).alias("src"), word_id(F.col("b")).alias("dst"), "w"))).alias("e"))  # and filters on ends don't hash again
    return clean_edges(one.select("e.src", "e.dst", "e.w"))


def first_seen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, doc, pos) of the first place of every word of English documents: a numbering by appearance, as crawls give it."""
    d = load(spark, sf_dir, "documents").where("lang = 'en'").select("doc_id", F.posexplode(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"))).alias("pos", "t"))
    return d.groupBy(word_id(F.col("t")).alias("id")).agg(F.min(F.struct("doc_id", "pos")).alias("m")).select("id", F.col("m.doc_id").alias("doc"), "m.pos")


def docword(spark: SparkSession, sf_dir: str) -> DataFrame:
    """document <-> word, both directions; documents have ids below 0: -1 - doc_id."""
    d = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split(F.lower(F.trim("text")), r"\s+")).alias("t")).where("t <> ''")
    e = d.select((F.lit(-1) - F.col("doc_id")).alias("src"), word_id(F.col("t")).alias("dst"), F.lit(1.0).alias("w"))
    return clean_edges(e.union(e.select("dst", "src", "w")))


def knn(spark: SparkSession, sf_dir: str, k: int = 8, block: int = 4096) -> DataFrame:
    """neighbour -> vector for its k nearest by cosine (ties by id); w: cosine, at least 0.

    Exact for any number of vectors: blocks of them meet as two matrices, each pair of blocks in a task of its own
    that hands on k rows a vector, and the best of these are kept."""
    v = load(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda e: e.cast("double")).alias("e")).where("vec_id is not null and e is not null")
    blocks = -(-v.count() // block) or 1
    v = v.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    others = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left, right = v.select("vec_id", "e", F.col("b").alias("q"), others.alias("p")), v.select("vec_id", "e", F.col("b").alias("p"), others.alias("q"))

    def best(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if x.empty or y.empty:
            return pd.DataFrame({"a": [], "b": [], "c": []}).astype({"a": "int64", "b": "int64", "c": "float64"})
        m, n = (np.array(f["e"].tolist()) for f in (x, y))
        c = np.round(m @ n.T / np.outer(np.sqrt((m * m).sum(1)), np.sqrt((n * n).sum(1))), 12)
        ids, to = x["vec_id"].to_numpy(), y["vec_id"].to_numpy()
        c[ids[:, None] == to[None, :]] = -np.inf
        top = np.lexsort((np.broadcast_to(to, c.shape), -c))[:, :k]
        out = pd.DataFrame({"a": np.repeat(ids, top.shape[1]), "b": to[top].ravel(), "c": np.take_along_axis(c, top, 1).ravel()})
        return out[np.isfinite(out["c"])]

    near = left.groupBy("q", "p").cogroup(right.groupBy("q", "p")).applyInPandas(best, "a long, b long, c double")
    top = near.withColumn("r", F.row_number().over(W.Window.partitionBy("a").orderBy(F.desc("c"), "b"))).where(F.col("r") <= k)
    return clean_edges(top.select(F.col("b").alias("src"), F.col("a").alias("dst"), F.greatest("c", F.lit(0.0)).alias("w")))


def near_copies(spark: SparkSession, sf_dir: str, words: int = 5, most: int = 64) -> DataFrame:
    """document <-> document that share a run of `words` words which at most `most` documents have; w: how many runs.

    A run that more documents have says little about a pair, so that every run gives at most most * most pairs."""
    d = load(spark, sf_dir, "documents").where("doc_id is not null").select("doc_id", F.split(F.lower(F.trim("text")), r"\s+").alias("t")).where(F.size("t") >= words)
    runs = d.select("doc_id", F.explode(F.transform(F.sequence(F.lit(1), F.size("t") - (words - 1)), lambda i: F.md5(F.array_join(F.slice("t", i, F.lit(words)), " ").cast("binary")))).alias("r")).distinct()
    few = runs.groupBy("r").agg(F.count("*").alias("c")).where(f"c between 2 and {most}").select("r")
    some = runs.join(few, "r")
    pairs = some.alias("x").join(some.alias("y"), "r").where("x.doc_id <> y.doc_id")
    return clean_edges(pairs.select(F.col("x.doc_id").alias("src"), F.col("y.doc_id").alias("dst"), F.lit(1.0).alias("w")))


def pagelinks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page -> link target; targets have ids of their own."""
    p = load(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'))).alias("t"))
    return clean_edges(p.select("page_id", (word_id(F.col("t")) + F.lit(TYPE * 1000)).alias("dst")).withColumnRenamed("page_id", "src").withColumn("w", F.lit(1.0)))


def turnflow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """turn -> next turn of the conversation, by role and text."""
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn", word_id(F.concat_ws("|", "role", "text")).alias("v"))
    return clean_edges(c.select(F.col("v").alias("src"), F.lead("v").over(W.Window.partitionBy("conv_id").orderBy("turn")).alias("dst"), F.lit(1.0).alias("w")))


def rmat(ids: DataFrame, a=0.57, b=0.19, c=0.19, seed: int = 42, each: int = 16) -> DataFrame:
    """Recursive-matrix edges, one for each row of ids(id): a level of the vertex ids takes one quadrant by 15 bits of a
    hash of the row's id. About `each` edges a vertex. Deterministic, row by row."""
    scale = max(1, round(math.log2(max(1, ids.count()) / each)))
    e = ids.select("id", *(F.conv(F.substring(F.md5(F.concat_ws("|", F.col("id").cast("string"), F.lit(str(g)), F.lit(str(seed))).cast("binary")), 1, 15), 16, 10).cast("long").alias(f"h{g}") for g in range(-(-scale // 4))))
    src = dst = F.lit(0).cast("long")
    for level in range(scale):
        u = F.shiftright(F.col(f"h{level // 4}"), 15 * (level % 4)).bitwiseAND(F.lit(32767)) / F.lit(32768.0)
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when((u >= a) & (u < a + b) | (u >= a + b + c), 1).otherwise(0)
    one = e.select(F.explode(F.array(F.struct(src.alias("src"), dst.alias("dst")))).alias("e"))  # so that filters on ends don't hash again
    return clean_edges(one.select("e.src", "e.dst", F.lit(1.0).alias("w")))


def lift(edges: DataFrame, r: int, seed: int = 42) -> DataFrame:
    """A random r-fold cover: r copies of every vertex and edge, each copy of an edge leading from its source's copy
    to another copy of its target. Degrees and shares served ahead stay as they are, at r times the size."""
    copy = F.explode(F.sequence(F.lit(0), F.lit(r - 1))).alias("i")
    to = F.pmod(F.col("i") + F.xxhash64("src", "dst", F.lit(seed)), F.lit(r))
    return edges.select("src", "dst", "w", copy).select((F.col("src") * r + F.col("i")).alias("src"), (F.col("dst") * r + to).alias("dst"), "w")


GRAPHS = {"copurchase": copurchase, "trade": trade, "handoff": handoff, "wordflow": wordflow, "docword": docword, "knn": knn, "pagelinks": pagelinks, "turnflow": turnflow, "near_copies": near_copies}

_WID = "('0x' || substr(md5({}), 1, 12))::BIGINT"
_CLEAN = "SELECT src::BIGINT AS src, dst::BIGINT AS dst, sum(w)::DOUBLE AS w FROM ({}) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst GROUP BY 1, 2"
SQL = {
    "copurchase": _CLEAN.format("SELECT a.l_partkey AS src, b.l_partkey AS dst, a.l_quantity AS w FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_shipdate < b.l_shipdate"),
    "trade": _CLEAN.format(
        f"SELECT l_suppkey AS src, {TYPE} + l_partkey AS dst, 1.0::DOUBLE AS w FROM lineitem UNION ALL SELECT {TYPE} + l_partkey, {2 * TYPE} + o_custkey, l_quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
        f" UNION ALL SELECT {2 * TYPE} + c_custkey, {3 * TYPE} + c_nationkey, 1.0 FROM customer UNION ALL SELECT {3 * TYPE} + s_nationkey, s_suppkey, 1.0 FROM supplier"
    ),
    "handoff": _CLEAN.format("SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst, 1.0 AS w FROM events"),
    "wordflow": _CLEAN.format(f"SELECT {_WID.format('t[i]')} AS src, {_WID.format('t[i + 1]')} AS dst, 1.0 AS w FROM (SELECT regexp_extract_all(lower(text), '[a-z]+') AS t FROM documents WHERE lang = 'en') d, unnest(range(1, len(t))) AS u(i)"),
    "docword": _CLEAN.format(
        f"SELECT * FROM (WITH d AS (SELECT doc_id, unnest(regexp_split_to_array(lower(trim(text)), '\\s+')) AS t FROM documents) SELECT -1 - doc_id AS src, {_WID.format('t')} AS dst, 1.0 AS w FROM d WHERE t <> '' UNION ALL SELECT {_WID.format('t')}, -1 - doc_id, 1.0 FROM d WHERE t <> '')"
    ),
    "knn": _CLEAN.format(
        "SELECT * FROM (WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings), c AS (SELECT a.vec_id AS a, b.vec_id AS b, round(list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))), 12) AS c FROM v a JOIN v b ON a.vec_id <> b.vec_id), r AS (SELECT *, row_number() OVER (PARTITION BY a ORDER BY c DESC, b) AS r FROM c) SELECT b AS src, a AS dst, greatest(c, 0.0) AS w FROM r WHERE r <= 8)"
    ),
    "pagelinks": _CLEAN.format(f"SELECT page_id AS src, {_WID.format('t')} + {TYPE * 1000} AS dst, 1.0 AS w FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS t FROM pages)"),
    "turnflow": _CLEAN.format(f"SELECT v AS src, lead(v) OVER (PARTITION BY conv_id ORDER BY turn) AS dst, 1.0 AS w FROM (SELECT conv_id, turn, {_WID.format(chr(39).join(['concat_ws(', '|', ', role, text)']))} AS v FROM conversations)"),
    "near_copies": _CLEAN.format(
        "SELECT * FROM (WITH d AS (SELECT doc_id, regexp_split_to_array(lower(trim(text)), '\\s+') AS t FROM documents), r AS (SELECT DISTINCT doc_id, md5(array_to_string(list_slice(t, i, i + 4), ' ')) AS r FROM d, unnest(range(1, len(t) - 3)) AS u(i) WHERE len(t) >= 5), f AS (SELECT r FROM r GROUP BY r HAVING count(*) BETWEEN 2 AND 64), s AS (SELECT r.* FROM r JOIN f USING (r)) SELECT x.doc_id AS src, y.doc_id AS dst, 1.0 AS w FROM s x JOIN s y ON x.r = y.r AND x.doc_id <> y.doc_id)"
    ),
}
