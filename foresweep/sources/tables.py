"""Tables of a scale-factor folder, the shared scratch folder, and edge-list readers and writers."""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE = "src long, dst long, w double"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path under spark.checkpoint.dir, the folder that all executors share; our own only where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"file://{tempfile.gettempdir()}/foresweep-scratch"
    return f"{base.rstrip('/')}/foresweep/{name}-{uuid.uuid4().hex}"


def saved(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read back, so that plans stay short and results survive lost executors."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clean_edges(edges: DataFrame, w: str | None = "w", self_loops: bool = False) -> DataFrame:
    """(src, dst, w) with non-null ids, one row for each pair, weights summed up."""
    e = edges.where("src is not null and dst is not null")
    if not self_loops:
        e = e.where("src <> dst")
    weight = F.coalesce(F.col(w).cast("double"), F.lit(0.0)) if w else F.lit(1.0)
    return e.groupBy(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).agg(F.sum(weight).alias("w"))


def read_edges(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """Edges from text with the declared schema; rows with a null id are rejected by clean_edges."""
    reader = spark.read.schema(EDGE)
    return reader.csv(path) if kind == "csv" else reader.json(path) if kind == "json" else reader.parquet(path)


def write_edges(edges: DataFrame, path: str, kind: str = "csv") -> None:
    getattr(edges.select("src", "dst", "w").write, kind)(path)


# --- tables in hash buckets -------------------------------------------------------------------
def append_buckets(df: DataFrame, key: str, buckets: int, parts: tuple[str, ...], name: str, into: str | None = None, order: tuple[str, ...] = ()) -> str:
    """Add df to a table in hash buckets of key, its folders parted by `parts`, its files in the order of `order`; a new one
    under the shared folder where `into` is None. Tables of one bucket count join on their keys without an exchange."""
    w = df.repartition(buckets, key).write.format("parquet").mode("append").bucketBy(buckets, key)
    w = w.sortBy(*order) if order else w
    w = w.partitionBy(*parts) if parts else w
    if into is None:
        into = f"{name}_{uuid.uuid4().hex}"
        _paths[into] = scratch(df.sparkSession, into)
        w = w.option("path", _paths[into])
    w.saveAsTable(into)
    return into


def overwrite_buckets(df: DataFrame, key: str, buckets: int, table: str) -> None:
    """Write df, with the columns of a table of append_buckets, over what the table holds."""
    names = df.sparkSession.table(table).columns  # those that part folders come last, and columns go by place
    df.select(*names).repartition(buckets, key).write.option("partitionOverwriteMode", "static").insertInto(table, overwrite=True)


def refreshed(df: DataFrame) -> None:
    """Whatever reads the files that df reads sees which there are now."""
    leaves = df._jdf.queryExecution().analyzed().collectLeaves()
    for i in range(leaves.size()):
        leaves.apply(i).relation().location().refresh()


@contextmanager
def in_buckets(spark: SparkSession, buckets: int):
    """Jobs within shuffle into as many partitions as their tables have buckets, and their plans are final: all sizes are
    known, and to plan anew after every shuffle takes longer than many a column does. Generated classes don't have a stage's
    number in their names, so that stages with the same code share one in Spark's cache of 100."""
    ours = {"spark.sql.adaptive.enabled": "false", "spark.sql.shuffle.partitions": str(buckets), "spark.sql.codegen.useIdInClassName": "false"}
    before = {k: spark.conf.get(k) for k in ours}
    for k, v in ours.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def removed(spark: SparkSession, *paths: str) -> None:
    """Delete written files that nothing reads any more."""
    for path in paths:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def scratch_size(spark: SparkSession, path: str) -> int:
    """Bytes under a path; 0 where it is missing."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    return fs.getContentSummary(p).getLength() if fs.exists(p) else 0


_paths: dict[str, str] = {}  # of tables that append_buckets wrote


def drop_table(spark: SparkSession, name: str) -> None:
    """Forget a table of append_buckets and delete its files."""
    spark._jsparkSession.sessionState().catalog().dropTable(spark._jsparkSession.sessionState().sqlParser().parseTableIdentifier(f"`{name}`"), True, False)
    removed(spark, _paths.pop(name))


def table_path(name: str) -> str:
    return _paths[name]


def stamp(spark: SparkSession, sf_dir: str) -> tuple:
    """(files, bytes, latest change) of a folder's tables: what is kept for a folder holds while this stays."""
    root = spark._jvm.org.apache.hadoop.fs.Path(sf_dir)
    fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return (0, 0, 0)
    files, size, at = 0, 0, 0
    found = fs.listFiles(root, True)
    while found.hasNext():
        f = found.next()
        files, size, at = files + 1, size + f.getLen(), max(at, f.getModificationTime())
    return (files, size, at)
