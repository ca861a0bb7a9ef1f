"""Ways for users to bring logic of their own; the engine's programs don't need them."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.partition import degrees
from ..sources.tables import load, scratch


def message_udf():
    @F.pandas_udf("double")
    def share(x: pd.Series, n: pd.Series) -> pd.Series:
        return x / n

    return share


def udf_pandas(spark: SparkSession, d: str, edges: DataFrame) -> DataFrame:
    """One rank iteration whose message is a pandas UDF over Arrow batches."""
    v = degrees(edges).withColumn("x", F.lit(1.0))
    m = edges.join(v.select(F.col("id").alias("src"), "x", "out_deg"), "src").groupBy("dst").agg(F.sum(message_udf()("x", "out_deg")).alias("s"))
    return v.join(m, F.col("id") == F.col("dst"), "left").select("id", F.round(0.15 + 0.85 * F.coalesce("s", F.lit(0.0)), 6).alias("x"))


def udf_grouped(spark: SparkSession, d: str) -> DataFrame:
    """Per event type, the number of runs of the same user: order-dependent logic on one group at a time."""

    def runs(pdf: pd.DataFrame) -> pd.DataFrame:
        u = pdf.sort_values(["ts", "event_id"])["user_id"]
        return pd.DataFrame({"event_type": [pdf["event_type"].iloc[0]], "runs": [int((u != u.shift()).sum())]})

    return load(spark, d, "events").select("event_type", "ts", "event_id", "user_id").groupBy("event_type").applyInPandas(runs, "event_type string, runs long")


class EdgeText:
    """A Python data source of edge lists, a line 'src dst w' an edge; registered as foresweep_edge_text."""

    @staticmethod
    def register(spark: SparkSession) -> None:
        from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

        class Reader(DataSourceReader):
            def __init__(self, path):
                self.path = path

            def partitions(self):
                from pyarrow import fs

                where, root = fs.FileSystem.from_uri(self.path)
                return [InputPartition(f.path) for f in where.get_file_info(fs.FileSelector(root)) if f.size and not f.base_name.startswith(("_", "."))]

            def read(self, partition):
                import pyarrow as pa
                from pyarrow import csv, fs

                where, _ = fs.FileSystem.from_uri(self.path)
                names = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("w", pa.float64())])
                with where.open_input_stream(partition.value) as f, csv.open_csv(f, read_options=csv.ReadOptions(column_names=names.names), parse_options=csv.ParseOptions(delimiter=" "), convert_options=csv.ConvertOptions(column_types=names)) as rows:
                    yield from rows

        class Source(DataSource):
            @classmethod
            def name(cls):
                return "foresweep_edge_text"

            def schema(self):
                return "src long, dst long, w double"

            def reader(self, schema):
                return Reader(self.options["path"])

        spark.dataSource.register(Source)


def udf_datasource(spark: SparkSession, d: str, edges: DataFrame) -> DataFrame:
    """Edges written as text and read by the Python data source, a task a file."""
    path = scratch(spark, "edge_text")
    edges.select(F.concat_ws(" ", "src", "dst", "w").alias("value")).write.text(path)
    EdgeText.register(spark)
    return spark.read.format("foresweep_edge_text").option("path", path).load()


def udf_udtf(spark: SparkSession, d: str) -> DataFrame:
    """Links of a page as rows of a Python table function."""

    @F.udtf(returnType="href string")
    class Links:
        def eval(self, html: str):
            for x in re.findall(r'href="([^"]*)"', html or ""):
                yield (x,)

    spark.udtf.register("foresweep_links", Links)
    load(spark, d, "pages").createOrReplaceTempView("foresweep_pages")
    return spark.sql("SELECT page_id, l.href FROM foresweep_pages, LATERAL foresweep_links(html) l")


def udf_sql(spark: SparkSession, d: str) -> DataFrame:
    """A SQL function, inlined by the optimizer: orders in eight chunks by ranges of their keys."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION foresweep_chunk(r BIGINT, n BIGINT, p INT) RETURNS INT RETURN CAST(floor(r * p / n) AS INT)")
    load(spark, d, "orders").createOrReplaceTempView("foresweep_orders")
    return spark.sql("SELECT o_orderkey AS id, foresweep_chunk(o_orderkey, n, 8) AS chunk FROM foresweep_orders CROSS JOIN (SELECT max(o_orderkey) + 1 AS n FROM foresweep_orders)")
