"""Jaccard self-join of documents on word n-grams, by rare-first prefixes.

1. Documents of equal n-gram sets form a class; one representative each goes on.
2. N-grams are put in one order, frequent ones last: by the level of a counter that an n-gram shares with
   others of its hash, over all documents, and by hash within a level. The counters are of fixed number. Any
   order gives the same result; this one keeps prefixes off the n-grams that many documents share.
3. Two sets that reach the threshold share an n-gram within their prefixes. Prefix entries meet on
   it, pass the length and positional filters, and each pair is verified once, behind a suffix
   filter, on whole sets, which are made only for documents that are in some pair.
4. Unless all links are asked for, a first round verifies each entry against one leader per n-gram
   (the entry that has it earliest), and the second round takes only pairs across the components
   found so far. So a large group of near copies costs about a pair per member; components stay exact.

Sets hold 64-bit hashes. Texts without words (null and empty too) have an empty set and link with
nothing; rows that repeat an id count as one document with all of their links; rows with a null id
get a null component.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

_MASK = (1 << 64) - 1


class Shingler:
    """Sorted distinct 64-bit hashes of the n-grams of a text."""

    def __init__(self, n: int):
        self.n, self.words = n, {}
        self.mult = np.array([pow(0x9E3779B97F4A7C15, 2 * i + 1, 1 << 64) for i in range(n)], np.uint64)

    def __call__(self, text: bytes) -> np.ndarray:
        words = common.space_words(text)
        if not words:
            return np.empty(0, np.uint64)
        if len(words) < self.n:
            return np.array([xxhash.xxh64_intdigest(b" ".join(words), seed=len(words))], np.uint64)
        known = self.words
        if len(known) > 400_000:
            known.clear()
        for w in set(words).difference(known):
            known[w] = xxhash.xxh64_intdigest(w)
        h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
        m = len(words) - self.n + 1
        x = h[:m] * self.mult[0]
        for i in range(1, self.n):
            x = (x ^ (x >> np.uint64(29))) + h[i : i + m] * self.mult[i]
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xD6E8FEB86659FD93)
        x ^= x >> np.uint64(32)
        x.sort()
        return x[np.r_[True, x[1:] != x[:-1]]]


COUNTERS = 21  # bits of an n-gram's hash that choose its counter


def counter_of(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - COUNTERS)).astype(np.int64)


def frequent(docs: DataFrame, n: int) -> np.ndarray:
    """The level of each counter, a quarter of an octave of its count: how many documents have one of its n-grams."""

    def count(batches):
        shingle, held, size = Shingler(n), [], 0
        total = np.zeros(1 << COUNTERS, np.uint32)
        for b in common.slices(batches):
            for t in common.texts(b):
                held.append(counter_of(shingle(t)).astype(np.int32))
                size += len(held[-1])
                if size > 2_000_000:
                    total += np.bincount(np.concatenate(held), minlength=len(total)).astype(np.uint32)
                    held, size = [], 0
        if held:
            total += np.bincount(np.concatenate(held), minlength=len(total)).astype(np.uint32)
        yield common.partial_rows(total)

    found = common.fan_in(docs.select("text").mapInArrow(count, "g int, blob binary"), lambda a, b: a + b.astype(np.uint64))
    return np.zeros(1 << COUNTERS, np.uint8) if found is None else np.minimum(255, 4 * np.log2(1 + found.astype(float))).astype(np.uint8)


def ordered(h: np.ndarray, levels: np.ndarray) -> np.ndarray:
    """The set, sorted by hash, with rare n-grams first."""
    return h[np.argsort(levels[counter_of(h)], kind="stable")]


def prefix_length(n: int, percent: int) -> int:
    return n - (percent * n + 99) // 100 + 1


def signatures(docs: DataFrame, n: int, percent: int, table) -> DataFrame:
    """(doc_id, n_shingles, digest of the whole set, prefix) of every document."""
    sent = docs.sparkSession.sparkContext.broadcast(table)
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("digest", pa.binary()), ("prefix", pa.list_(pa.int64()))])

    def run(batches):
        shingle = Shingler(n)
        for b in common.slices(batches):
            sets = [shingle(t) for t in common.texts(b)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary()), pa.array([ordered(s, sent.value)[: prefix_length(len(s), percent)].view(np.int64) if len(s) else [] for s in sets], pa.list_(pa.int64()))], schema=schema)

    return docs.mapInArrow(run, "doc_id long, n_shingles long, digest binary, prefix array<long>")


class Bloom:
    """Which ids may be in a set; of fixed size, so that it can be broadcast at any scale."""

    BITS = 25

    @classmethod
    def places(cls, ids: np.ndarray):
        x = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (x >> np.uint64(64 - cls.BITS)).astype(np.int64), ((x & np.uint64(0xFFFFFFFF)) >> np.uint64(32 - cls.BITS)).astype(np.int64)

    @classmethod
    def of(cls, ids: DataFrame) -> np.ndarray:
        def run(batches):
            bits = np.zeros(1 << cls.BITS, bool)
            for b in batches:
                for p in cls.places(b.column(0).to_numpy(zero_copy_only=False)):
                    bits[p] = True
            yield common.partial_rows(np.packbits(bits))

        found = common.fan_in(ids.coalesce(16).mapInArrow(run, "g int, blob binary"), lambda a, b: a | b)
        return found if found is not None else np.zeros(1 << cls.BITS - 3, np.uint8)

    @staticmethod
    def test(bits: np.ndarray, ids: np.ndarray) -> np.ndarray:
        ok = np.ones(len(ids), bool)
        for p in Bloom.places(ids):
            ok &= (bits[p >> 3] >> (7 - (p & 7)).astype(np.uint8) & 1).astype(bool)
        return ok


def entries(reps: DataFrame, bits: np.ndarray) -> DataFrame:
    """(gram, rep, n, pos) of the prefixes, without most of the grams that a Bloom filter of the shared ones lacks."""
    sent = reps.sparkSession.sparkContext.broadcast(bits)

    def run(batches):
        for b in common.slices(batches, 2048):
            lists = b.column(2)
            flat, sizes = lists.flatten().to_numpy(zero_copy_only=False), np.diff(lists.offsets.to_numpy())
            row = np.repeat(np.arange(len(sizes)), sizes)
            pos = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            hit = np.flatnonzero(Bloom.test(sent.value, flat))
            at = pa.array(row[hit])
            yield pa.RecordBatch.from_arrays([pa.array(flat[hit]), b.column(0).take(at), b.column(1).take(at), pa.array(pos[hit], pa.int32())], ["gram", "rep", "n", "pos"])

    return reps.select("rep", "n", "prefix").mapInArrow(run, "gram long, rep long, n long, pos int")


def reaches(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether the sets' Jaccard similarity is percent or more. The suffix filter bounds the overlap by
    that of the counts in equal parts of the hash range, before the sets are intersected."""
    need = -(-percent * (len(a) + len(b)) // (100 + percent))
    if min(len(a), len(b)) < need:
        return False
    if len(a) > 64:
        parts = np.arange(1, 16, dtype=np.uint64) << np.uint64(60)
        count = lambda x: np.diff(np.r_[0, np.searchsorted(x, parts), len(x)])
        if np.minimum(count(a), count(b)).sum() < need:
            return False
    both = np.concatenate([a, b])
    both.sort(kind="stable")
    return int((both[1:] == both[:-1]).sum()) >= need


def verified(pairs: DataFrame, docs: DataFrame, reps: DataFrame, n: int, percent: int) -> DataFrame:
    """Those of pairs(a, b) whose whole sets reach the threshold, written to the shared folder.

    First the whole prefixes are compared: what two sets share outside both prefixes lies behind the
    prefix of one of them, so the overlap is at most that of the prefixes plus the longer rest."""
    spark = docs.sparkSession
    left, right = (reps.select(F.col("rep").alias(k), F.col("n").alias(f"n_{k}"), F.col("prefix").alias(f"p_{k}")) for k in "ab")
    most = F.size(F.array_intersect("p_a", "p_b")) + F.greatest(F.col("n_a") - F.size("p_a"), F.col("n_b") - F.size("p_b"))
    pairs = common.saved(pairs.join(left, "a").join(right, "b").where((100 + percent) * most >= percent * (F.col("n_a") + F.col("n_b"))).select("a", "b").distinct(), "candidates")
    ids = pairs.select(F.col("a").alias("id")).union(pairs.select("b"))
    bits = spark.sparkContext.broadcast(Bloom.of(ids))

    def sets(batches):
        shingle, seen = Shingler(n), bits.value
        for b in common.slices(batches):
            hit = np.flatnonzero(Bloom.test(seen, b.column(0).to_numpy(zero_copy_only=False)))
            if len(hit):
                some = b.take(pa.array(hit))
                yield pa.RecordBatch.from_pydict({"id": some.column(0), "grams": [shingle(t).tobytes() for t in common.texts(some)]}, schema=pa.schema([("id", pa.int64()), ("grams", pa.binary())]))

    found = common.saved(docs.where("doc_id is not null").mapInArrow(sets, "id long, grams binary"), "sets")

    def check(batches):
        for b in common.slices(batches, 512):
            ok = [reaches(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), percent) for x, y in zip(b.column("x").to_pylist(), b.column("y").to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b")], ["a", "b"]).filter(pa.array(ok, pa.bool_()))

    left, right = found.select(F.col("id").alias("a"), F.col("grams").alias("x")), found.select(F.col("id").alias("b"), F.col("grams").alias("y"))
    links = common.saved(pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(check, "a long, b long").distinct(), "links")
    common.dropped(found, pairs)
    return links


def _passes(x: str, y: str, percent: int):
    """Length and positional filter on two prefix entries of a shared n-gram."""
    n, m = F.col(f"{x}.n"), F.col(f"{y}.n")
    rest = F.least(n - F.col(f"{x}.pos"), m - F.col(f"{y}.pos"))
    return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & ((100 + percent) * rest >= percent * (n + m))


def join(docs: DataFrame, n: int = 3, percent: int = 90, all_links: bool = False, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(members, classes, links): members(doc_id, n_shingles, digest) of every row; classes(digest, rep)
    with the smallest id of each distinct set; links(a, b) between representatives: all of them, or
    enough to connect every component."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    rows = common.saved(signatures(docs, n, percent, frequent(docs, n)), "signatures")
    members = rows.select("doc_id", "n_shingles", "digest")
    classes = common.saved(rows.where("digest is not null").groupBy("digest").agg(F.min("doc_id").alias("rep")), "classes")
    # one row per class: its representative's prefix (rows that repeat an id and a set are alike)
    own = classes.where("rep is not null").withColumnRenamed("digest", "own")
    reps = common.saved(rows.join(own, (F.col("doc_id") == F.col("rep")) & (F.col("digest") == F.col("own"))).select("rep", F.col("n_shingles").alias("n"), "prefix"), "representatives")
    shared = common.saved(reps.select(F.explode("prefix").alias("gram")).groupBy("gram").agg(F.count("*").alias("c")).where("c > 1").select("gram"), "grams_met")
    met = common.saved(entries(reps, Bloom.of(shared)).join(shared, "gram"), "shared_grams")
    links = None
    if not all_links:
        lead = met.groupBy("gram").agg(F.min(F.struct("pos", "n", "rep")).alias("f")).select("gram", "f.pos", "f.n", "f.rep")
        star = met.alias("x").join(lead.alias("y"), "gram").where((F.col("x.rep") != F.col("y.rep")) & _passes("x", "y", percent))
        star = star.select(F.least("x.rep", "y.rep").alias("a"), F.greatest("x.rep", "y.rep").alias("b")).distinct()
        links = verified(star, docs, reps, n, percent)
        known = common.saved(common.components(links), "first_components")
        tagged = met.join(known, met.rep == known.node, "left").select("gram", "rep", "n", "pos", F.coalesce("component_id", "rep").alias("comp"))
        mixed = tagged.groupBy("gram").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("gram")
        tagged = common.saved(tagged.join(mixed, "gram"), "mixed_grams")
    else:
        tagged = met.withColumn("comp", F.col("rep"))
    x, y = tagged.alias("x"), tagged.alias("y")
    cross = x.join(y, (F.col("x.gram") == F.col("y.gram")) & (F.col("x.comp") < F.col("y.comp")) & _passes("x", "y", percent))
    cross = cross.select(F.least("x.rep", "y.rep").alias("a"), F.greatest("x.rep", "y.rep").alias("b")).distinct()
    if links is None:
        return members, classes, verified(cross, docs, reps, n, percent)
    more = verified(cross.join(links, ["a", "b"], "left_anti"), docs, reps, n, percent)
    common.dropped(tagged, met, known, shared, reps)
    return members, classes, links.union(more)


def similar_documents(docs: DataFrame, n: int = 3, percent: int = 90, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row: the smallest id reachable by links."""
    members, classes, links = join(docs, n, percent, False, id_col, text_col)
    groups = components_of(classes, links)
    out = members.join(groups, "digest", "left")
    return out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def components_of(classes: DataFrame, links: DataFrame) -> DataFrame:
    """(digest, component_id) of classes that have more than one document or a link."""
    found = common.saved(common.components(links), "components")
    return classes.join(found, classes.rep == found.node, "left").select("digest", F.coalesce("component_id", "rep").alias("component_id"))


def op8_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_documents(common.table(spark, sf_dir, "documents"), 3, 90)


OP8_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, list_filter(regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, md5(array_to_string(list_slice(w, i, i + 2), ' ')) AS g FROM d, unnest(range(1, greatest(len(w) - 2, 1) + 1)) AS t(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
few AS (SELECT g FROM s GROUP BY g HAVING count(*) > 1),
sh AS (SELECT s.* FROM s JOIN few USING (g)),
pairs AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM sh x JOIN sh y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM pairs JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * k >= 90 * (p.n + q.n - k)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS a, doc_id AS b FROM d UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id
FROM d LEFT JOIN n USING (doc_id) JOIN (SELECT a, min(b) AS component_id FROM r GROUP BY a) c ON c.a = d.doc_id
"""
