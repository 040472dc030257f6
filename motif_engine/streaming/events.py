"""Streams of events and edges: windows, sessions, late data, two-edge paths, and matches against stored candidates."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.storage import shared_dir


def stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """Parquet files as a stream; ``path`` may be a folder or a pattern of files. Event times get the type that watermarks need."""
    rows = spark.readStream.schema(schema).parquet(path)
    local = [f.name for f in schema.fields if f.dataType.typeName() == "timestamp_ntz"]
    return rows.withColumns({c: F.col(c).cast("timestamp") for c in local}) if local else rows


def tumbling_counts(events: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sliding_counts(events: DataFrame, size: str = "2 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size, slide), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """One row for each burst of a user's events: a session graph's size."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("session"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def paths_of_two(events: DataFrame, first: str, second: str, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Pairs of events of one user, ``second`` after ``first`` within a time; both sides' state is bounded by the watermark."""
    a = events.where(F.col("event_type") == first).select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta")).withWatermark("ta", late)
    b = events.where(F.col("event_type") == second).select(F.col("event_id").alias("b"), F.col("user_id").alias("u"), F.col("ts").alias("tb")).withWatermark("tb", late)
    return a.join(b, (F.col("user_id") == F.col("u")) & (F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr(f"INTERVAL {within}"))).select("a", "b")


def match_edges(edges: DataFrame, cand: DataFrame, a: int, b: int) -> DataFrame:
    """New edges (src, dst) whose ends are stored candidates of pattern nodes ``a`` and ``b``."""
    side = lambda i, c: cand.where(F.col("mask").bitwiseAND(F.lit(1 << i).cast("long")) != 0).select(F.col("v").alias(c))
    return edges.join(side(a, "src"), "src").join(side(b, "dst"), "dst")


def cooccurrence(pairs: DataFrame) -> DataFrame:
    """The accumulating graph of a stream of (src, dst): each edge with how often it came."""
    return pairs.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))


def to_table(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there now and returns what it wrote, as Parquet in the shared folder: no row of it reaches the driver.

    In append mode each batch has a folder of its own number, in complete mode the last batch replaces those before it.
    """
    spark = df.sparkSession
    at = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    spark.createDataFrame([], df.schema).write.parquet(f"{at}/rows/batch=none")  # a stream without rows has no batch

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/rows/batch={number if mode == 'append' else 'last'}")

    query = df.writeStream.foreachBatch(put).queryName(name).option("checkpointLocation", f"{at}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).option("recursiveFileLookup", "true").parquet(f"{at}/rows")


def write_once(df: DataFrame, path: str, checkpoint: str, key: list[str], mode: str = "append"):
    """An idempotent sink: each batch goes to a folder of its own number, so that a batch repeated after a failure replaces itself."""

    def put(batch: DataFrame, number: int) -> None:
        batch.dropDuplicates(key).write.mode("overwrite").parquet(f"{path}/batch={number}")

    query = df.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()


Sink = Callable[[DataFrame, int], None]
