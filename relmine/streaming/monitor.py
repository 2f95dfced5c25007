"""Support of items over event streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.functions.session import ensure_checkpoint_dir


def window_support(events: DataFrame, window: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events and distinct users for each window and item of a stream (or table) with ts, user_id, event_type.

    Rows later than ``late`` behind the newest are dropped once their window is final.  Users are counted from
    (window, item, user) groups, so the state is a row for each of them."""
    timed = events.withWatermark("ts", late) if events.isStreaming else events
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    return timed.groupBy(span.alias("span"), F.col("event_type").alias("item"), "user_id").agg(F.count("*").alias("n"))


def finished(groups: DataFrame) -> DataFrame:
    """(day_start in seconds, item, n_events, support) from the groups of window_support."""
    start = F.unix_timestamp(F.col("span.start").cast("timestamp")) if dict(groups.dtypes)["span"].find("timestamp_ntz") < 0 else F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01 00:00:00', span.start)")
    return groups.groupBy(start.cast("long").alias("day_start"), "item").agg(F.sum("n").alias("n_events"), F.count("*").alias("support"))


def window_support_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events as a stream, read to its end; each trigger replaces the groups in the shared folder."""
    ensure_checkpoint_dir(spark)
    path = f"{sf_dir}/events.parquet"
    table = spark.read.parquet(path)
    stream = spark.readStream.schema(table.schema).parquet(f"{sf_dir}/[e]vents.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    root = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/stream-{uuid.uuid4().hex}"
    query = (
        window_support(stream).writeStream.outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"{root}/state")
        .foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{root}/groups")).start()
    )
    query.awaitTermination()
    return finished(spark.read.parquet(f"{root}/groups"))
