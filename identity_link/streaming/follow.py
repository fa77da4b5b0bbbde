"""Live upkeep of follows, popularity and co-occurrence from an event stream.

Each stream, run to the end of its input, gives what the batch operator gives on the same rows. State lives in the
stream's checkpoint or in a table that each batch rewrites under a new version; both are in folders that the caller names.
"""

from __future__ import annotations

import json
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from identity_link.sources.text_world import follow_feed

EVENTS = T.StructType([
    T.StructField("event_id", T.LongType()),
    T.StructField("ts", T.TimestampNTZType()),
    T.StructField("user_id", T.LongType()),
    T.StructField("event_type", T.StringType()),
    T.StructField("value", T.DoubleType()),
    T.StructField("props", T.StringType()),
])


def stream_events(spark: SparkSession, folder: str, pattern: str = "events*.parquet", files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def run_to_end(df: DataFrame, folder: str, on_batch: Callable[[DataFrame, int], None] | None = None, mode: str = "append") -> list[dict]:
    """Runs a stream over all there is and returns its progress reports. Without ``on_batch`` rows go to Parquet files in the folder."""
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True)
    query = (writer.foreachBatch(on_batch) if on_batch else writer.format("parquet").option("path", f"{folder}/rows")).start()
    try:
        query.awaitTermination()
        return [json.loads(p.json) if hasattr(p, "json") else p for p in query.recentProgress]
    finally:
        query.stop()


def _versions(spark: SparkSession, folder: str) -> list[int]:
    """The complete versions of a table, oldest first."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(folder)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return []
    names = [s.getPath().getName() for s in fs.listStatus(root)]
    return sorted(int(n[1:]) for n in names if n[:1] == "v" and n[1:].isdigit() and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{folder}/{n}/_SUCCESS")))


def _forget(spark: SparkSession, folder: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def stream_follow_state(events: DataFrame, folder: str) -> DataFrame:
    """(src, dst) whose latest operation is a follow: each batch is merged into the latest operation per edge.

    A batch writes a new version of the table from the newest complete one before it, so a repeated batch gives the same version again and a
    restarted stream goes on from what is on disk. The version before the newest is kept for a repeated batch; older ones go.
    """
    spark = events.sparkSession
    key = F.struct("ts", "event_id")
    root = f"{folder}/state"

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.where(F.col("op") != "signup").select("src", "dst", "op", "ts", "event_id")
        known = [v for v in _versions(spark, root) if v < number]
        old = spark.read.parquet(f"{root}/v{known[-1]}") if known else new.limit(0)
        both = old.unionByName(new).groupBy("src", "dst").agg(F.max_by(F.struct("op", "ts", "event_id"), key).alias("s"))
        both.select("src", "dst", "s.op", "s.ts", "s.event_id").write.mode("overwrite").parquet(f"{root}/v{number}")
        for v in known[:-1]:
            _forget(spark, f"{root}/v{v}")

    run_to_end(follow_feed(events), folder, merge)
    known = _versions(spark, root)
    if not known:
        return spark.createDataFrame([], "src long, dst long")
    return spark.read.parquet(f"{root}/v{known[-1]}").where(F.col("op") == "follow").select("src", "dst")


def stream_popularity(events: DataFrame, folder: str) -> DataFrame:
    """(account_id, indegree) from the follow state: distinct followers, unfollows taken off."""
    return stream_follow_state(events, folder).groupBy(F.col("dst").alias("account_id")).agg(F.count(F.lit(1)).alias("indegree"))


def windowed_counts(events: DataFrame, size: str = "1 day", lateness: str = "1 day") -> DataFrame:
    """Events per window and type; rows later than the watermark are dropped, see ``late_rows``."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    marked = timed.withWatermark("ts", lateness) if events.isStreaming else timed
    return marked.groupBy(F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def late_rows(progress: list[dict]) -> int:
    """Rows that a finished stream dropped for lateness, from its progress reports (see ``run_to_end``)."""
    return sum(int(o["numRowsDroppedByWatermark"]) for p in progress for o in p["stateOperators"])


def window_cooccurrence(events: DataFrame, size: str = "1 hour", slide: str | None = None, lateness: str = "1 day") -> DataFrame:
    """(start, dst, a, b): pairs of users who touch the same target within one window.

    Distinct touches are joined with themselves on window and target, so no row holds a target's users and a target that many touch can be split.
    """
    feed = follow_feed(events).withColumn("ts", F.col("ts").cast("timestamp"))
    marked = feed.withWatermark("ts", lateness) if events.isStreaming else feed
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    touches = marked.select(window.alias("window"), "dst", "src").dropDuplicates(["window", "dst", "src"])
    x, y = touches.select("window", "dst", F.col("src").alias("a")), touches.select("window", "dst", F.col("src").alias("b"))
    return x.join(y, ["window", "dst"]).where("a < b").select(F.col("window.start").alias("start"), "dst", "a", "b")


def session_activity(events: DataFrame, gap: str = "30 minutes", lateness: str = "1 day") -> DataFrame:
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    marked = timed.withWatermark("ts", lateness) if events.isStreaming else timed
    return marked.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def follow_backs(events: DataFrame, within: str = "1 day", lateness: str = "1 day") -> DataFrame:
    """Follow and follow-back of two ids within a time, as a stream-stream join under two watermarks."""
    feed = follow_feed(events).where(F.col("op") == "follow").withColumn("ts", F.col("ts").cast("timestamp"))
    mark = (lambda d, c: d.withWatermark(c, lateness)) if events.isStreaming else (lambda d, c: d)
    x = mark(feed.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("ts").alias("t1"), F.col("event_id").alias("e1")), "t1")
    y = mark(feed.select(F.col("dst").alias("u"), F.col("src").alias("v"), F.col("ts").alias("t2"), F.col("event_id").alias("e2")), "t2")
    return x.join(y, ["u", "v"]).where(F.expr(f"t2 > t1 AND t2 <= t1 + INTERVAL {within} AND u <> v")).select("u", "v", "e1", "e2")
