"""Streams over event files: windows, deduplication, late rows, and edges kept up to date.

Every query here runs with Trigger.AvailableNow on a file source, so that it ends and can be compared
with the batch result. Checkpoints and results are written to the shared folder."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import load, scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, sf_dir: str, twice: bool = False) -> DataFrame:
    """events as a stream, ts with a time zone; twice: every row two times, as from an at-least-once feed.

    The file source takes folders, so the table is fed from a folder that holds it alone."""
    feed = scratch(spark, "feed")
    load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", "props").write.parquet(f"{feed}/part=0")
    if twice:
        load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", "props").write.parquet(f"{feed}/part=1")
    return spark.readStream.schema(EVENTS).parquet(f"{feed}/part=*").withColumn("ts", F.col("ts").cast("timestamp"))


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to the end of its input and return what it wrote."""
    spark, out = stream.sparkSession, scratch(stream.sparkSession, "stream")
    if mode == "append":
        q = stream.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{out}/log").trigger(availableNow=True).start(f"{out}/rows")
    else:
        last = []
        q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{out}/log").trigger(availableNow=True).foreachBatch(lambda df, i: (df.write.mode("overwrite").parquet(f"{out}/rows/{i}"), last.append(i))[0]).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/rows" if mode == "append" else f"{out}/rows/{last[-1]}")


def tumbling(spark, d) -> DataFrame:
    s = source(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return finished(s, "complete").select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(spark, d) -> DataFrame:
    s = source(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return finished(s, "complete").select(F.col("window.start").alias("start"), "n")


def session(spark, d) -> DataFrame:
    """Sessions of a user: events less than 30 minutes apart. A sentinel row past all others closes the last ones."""
    s = source(spark, d).withWatermark("ts", "0 seconds").groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return finished(s, "complete").select(F.col("w.start").alias("start"), "user_id", "n")


def dedup(spark, d) -> DataFrame:
    return finished(source(spark, d, True).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


def stream_static(spark, d) -> DataFrame:
    names = load(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    s = source(spark, d).join(names, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    return finished(s, "complete")


def stream_stream(spark, d) -> DataFrame:
    """Clicks followed by a purchase of the same user within an hour."""
    c = source(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("ct")).withWatermark("ct", "1 hour")
    p = source(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("v"), F.col("ts").alias("pt")).withWatermark("pt", "1 hour")
    return finished(c.join(p, F.expr("u = v AND pt > ct AND pt <= ct + INTERVAL 1 HOUR")).select("click", "purchase"))


def foreach_batch(spark, d) -> DataFrame:
    """Events per user kept up to date batch by batch: each batch's sums merge into the written table."""
    out, log = scratch(spark, "merged"), scratch(spark, "log")
    versions: list[str] = []

    def merge(df, i):
        now = df.groupBy("user_id").agg(F.count("*").alias("n"))
        if versions:
            now = now.union(spark.read.parquet(versions[-1])).groupBy("user_id").agg(F.sum("n").alias("n"))
        now.write.mode("overwrite").parquet(f"{out}/{i}")
        versions.append(f"{out}/{i}")

    q = source(spark, d).writeStream.foreachBatch(merge).option("checkpointLocation", log).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(versions[-1]) if versions else spark.createDataFrame([], "user_id long, n long")


def handoff(spark, d) -> DataFrame:
    """Edges user -> next user of the same event type, from a state of the last user per type.

    Rows of one batch are put in order of (ts, event_id); a batch has all rows of one trigger."""

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        last = state.get[0] if state.exists else None
        users = rows["user_id"].tolist()
        src = ([last] if last is not None else []) + users[:-1]
        dst = users if last is not None else users[1:]
        state.update((users[-1],))
        yield pd.DataFrame({"src": src, "dst": dst}, dtype="int64")

    s = source(spark, d).select("event_type", "ts", "event_id", "user_id").groupBy("event_type").applyInPandasWithState(step, "src long, dst long", "last long", "append", "NoTimeout")
    return finished(s).where("src <> dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("w"))


def late(spark, d) -> DataFrame:
    """Events per type that a stream with a watermark counts when the odd event ids arrive in a second batch: rows of hours
    that the first batch's watermark has closed are dropped."""
    feed, out = scratch(spark, "feed"), scratch(spark, "late")
    e = load(spark, d, "events").select("event_id", "ts", "user_id", "event_type", "value", "props")
    e.where("event_id % 2 = 0").coalesce(1).write.parquet(f"{feed}/part=0")
    stream = lambda: spark.readStream.schema(EVENTS).parquet(f"{feed}/part=*").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))

    def go(i):
        q = stream().writeStream.outputMode("update").option("checkpointLocation", f"{out}/log").trigger(availableNow=True).foreachBatch(lambda df, k: df.write.mode("overwrite").parquet(f"{out}/rows/feed={i}/batch={k}")).start()
        q.awaitTermination()

    go(0)
    e.where("event_id % 2 = 1").coalesce(1).write.parquet(f"{feed}/part=1")
    go(1)
    rows = spark.read.schema("window struct<start: timestamp, end: timestamp>, event_type string, n long").parquet(f"{out}/rows/*/*")
    return rows.groupBy("window", "event_type").agg(F.max("n").alias("n")).groupBy("event_type").agg(F.sum("n").alias("counted"))


QUERIES = {"st_tumbling": tumbling, "st_sliding": sliding, "st_session": session, "st_dedup": dedup, "st_stream_static": stream_static, "st_stream_stream": stream_stream, "st_foreach_batch": foreach_batch, "st_handoff": handoff, "st_late": late}
SQL = {
    "st_tumbling": "SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "st_sliding": "SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL 1 DAY * k AS start, count(*) AS n FROM events, range(2) t(k) GROUP BY 1",
    "st_session": "WITH a AS (SELECT user_id, ts, coalesce((ts - lag(ts) OVER w >= INTERVAL 30 MINUTE)::INT, 1) AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM a) SELECT min(ts) AS start, user_id, count(*) AS n FROM b GROUP BY user_id, s",
    "st_dedup": "SELECT event_id, user_id FROM events",
    "st_stream_static": "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1",
    "st_stream_stream": "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR",
    "st_foreach_batch": "SELECT user_id, count(*) AS n FROM events GROUP BY 1",
    "st_late": "WITH h AS (SELECT event_type, event_id % 2 AS odd, time_bucket(INTERVAL 1 HOUR, ts, TIMESTAMP '1970-01-01') + INTERVAL 1 HOUR AS closed, ts FROM events), w AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM h WHERE odd = 0) SELECT event_type, count(*)::BIGINT AS counted FROM h, w WHERE odd = 0 OR closed > mark GROUP BY 1",
    "st_handoff": "SELECT src, dst, count(*)::DOUBLE AS w FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2",
}
