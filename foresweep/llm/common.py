"""Shared folder, written tables, bounded frequency summaries and connected components."""

from __future__ import annotations

import math
import pickle
import tempfile
import uuid
import zlib
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


# --- the folder every executor sees -----------------------------------------------------------
def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; only where it is unset (tests) a folder of our own."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"file://{tempfile.gettempdir()}/foresweep-scratch"
    return base.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/foresweep/{name}-{uuid.uuid4().hex}"


#: For rows of some MB: row groups end at about 8 MB, looked at after every row. Parquet looks first after 100 rows, so that a task
#: would hold up to 100 of them to write, and a reader's batch a whole row group of them.
LARGE_ROWS = {"parquet.block.size": 8 << 20, "parquet.page.size.row.check.min": 1, "parquet.page.size.row.check.max": 1}


def saved(df: DataFrame, name: str, large_rows: bool = False) -> DataFrame:
    """Write df under the shared folder and read it back: cuts lineage and survives lost executors."""
    path = new_path(df.sparkSession, name)
    df.write.options(**(LARGE_ROWS if large_rows else {})).parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._scratch = path
    return back


def dropped(*frames: DataFrame) -> None:
    """Delete tables that saved() wrote, once nothing reads them any more."""
    for df in frames:
        path, spark = getattr(df, "_scratch", None), df.sparkSession
        if path:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# --- Arrow batches ----------------------------------------------------------------------------
BATCH = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1024, "spark.sql.execution.arrow.maxBytesPerBatch": 8_000_000}


def small_batches(spark: SparkSession) -> None:
    """From now on the session hands Python at most 1,024 rows and some 8 MB at once, or less where it is set to less.

    A task holds a batch in the JVM's direct memory, in the pipe's buffers and in Python; with Spark's 10,000 rows
    that is some 50 MB of texts each time. Results don't hang on it."""
    for key, most in BATCH.items():
        now = spark.conf.get(key).rstrip("bB")
        if not now.isdigit() or not 0 < int(now) <= most:
            spark.conf.set(key, most)


def slices(batches: Iterable[pa.RecordBatch], rows: int = 256, mb: int = 8) -> Iterator[pa.RecordBatch]:
    """Smaller slices, so that what Python holds at once is bounded by rows and bytes (or by one row)."""
    for b in batches:
        n, at = b.num_rows, 0
        if not n:
            continue
        step = max(1, min(rows, int(n * mb * 1e6 / max(1, b.nbytes))))
        while at < n:
            yield b.slice(at, min(step, n - at))
            at += step


def texts(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """UTF-8 bytes of each text; null: empty."""
    return [x or b"" for x in batch.column(name).cast(pa.binary()).to_pylist()]


LOWER = bytes(c + 32 if 0x41 <= c <= 0x5A else c for c in range(256))


def space_words(text: bytes) -> list[bytes]:
    """Lower-cased (A-Z) words between the six ASCII blanks."""
    return text.translate(LOWER).split()


# --- summaries of bounded size ----------------------------------------------------------------
def packed(x) -> bytes:
    return zlib.compress(pickle.dumps(x, 5), 1)


def unpacked(b: bytes):
    return pickle.loads(zlib.decompress(b))


def fan_in(partials: DataFrame, merge: Callable) -> Iterator:
    """Merge one packed partial per task (columns g int, blob binary) over two levels.

    The first level streams about sqrt(tasks) partials in each merging task, the driver streams the
    rest one at a time: neither holds more than two partials, whose size merge() bounds."""

    def level(batches):
        total = None
        for b in batches:
            for x in b.column("blob").to_pylist():
                total = unpacked(x) if total is None else merge(total, unpacked(x))
        if total is not None:
            yield pa.RecordBatch.from_pydict({"blob": [packed(total)]}, schema=pa.schema([("blob", pa.binary())]))

    groups = max(1, min(1024, math.isqrt(max(1, partials.rdd.getNumPartitions()))))
    total = None
    for row in partials.repartition(groups).mapInArrow(level, "blob binary").toLocalIterator():
        x = unpacked(bytes(row.blob))
        total = x if total is None else merge(total, x)
    return total


def partial_rows(x) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"g": [TaskContext.get().partitionId()], "blob": [packed(x)]}, schema=pa.schema([("g", pa.int32()), ("blob", pa.binary())]))


def frequent_terms(df: DataFrame, terms_of: Callable[[pa.RecordBatch], Iterable], per_task: int, total: int, least: int = 1) -> list[tuple]:
    """About the most frequent terms over all rows: (term, count) by falling count, at most `total`.

    Each task counts all of its terms, keeping a bounded counter, and hands on its `per_task` best.
    The counts are lower bounds; callers use them only to order or to cache, never for results."""

    def best(c: Counter, k: int) -> dict:
        return dict(sorted(((t, n) for t, n in c.items() if n >= least), key=lambda x: (-x[1], x[0]))[:k])

    def count(batches):
        c = Counter()
        for b in slices(batches):
            c.update(terms_of(b))
            if len(c) > 400_000:
                c = Counter(dict(c.most_common(200_000)))
        yield partial_rows(best(c, per_task))

    def merge(a: dict, b: dict) -> dict:
        c = Counter(a)
        c.update(b)
        return dict(c.most_common(2 * total)) if len(c) > 4 * total else dict(c)

    found = fan_in(df.mapInArrow(count, "g int, blob binary"), merge) or {}
    return sorted(found.items(), key=lambda x: (-x[1], x[0]))[:total]


# --- connected components ---------------------------------------------------------------------
def components(edges: DataFrame) -> DataFrame:
    """(node, component_id) for every node of edges(a, b): the smallest node it can reach.

    Alternates two star contractions (each edge moves to the smallest neighbour of its larger, then
    of its smaller side) until the edge set stands still. Each round is written to the shared folder
    and only a count and a checksum come to the driver."""
    def written(df, name, few):
        """The table with its row count and checksum, which the write itself observes."""
        seen = Observation()
        df = df.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s"))
        table = saved(df.coalesce(few) if few else df, name)
        return table, (seen.get["n"], seen.get["s"])

    first = edges.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    now, seen = written(first, "edges", 0)
    while seen[0]:  # every round but the last moves an edge to a smaller node
        few = max(1, -(-seen[0] // 200_000))  # tasks, by the rows there are
        both = now.select("u", "v").union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min(F.least("u", "v")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large, _ = written(large, "large_star", few)
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        after, sums = written(small, "small_star", few)
        dropped(large, now)
        now, was, seen = after, seen, sums
        if seen == was:
            break
    # now: stars, every edge leads from a node to the smallest of its component
    out = now.select(F.col("u").alias("node"), F.col("v").alias("component_id"))
    return out.union(out.select(F.col("component_id").alias("node"), "component_id").distinct())
