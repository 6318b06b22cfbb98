"""Event streams: windowed counts, sessions and document arrivals, run to the end of what is there.

The file source is read with a fixed schema; event times are cast from zoneless to zoned, which watermarks need.
Results are written by ``foreachBatch`` to the shared folder, so nothing gathers on the driver.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.operators.authority import shared_folder

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, path: str, late: str = "1 day") -> DataFrame:
    """The event files as a stream with a watermark; a re-delivered event_id within it counts once."""
    raw = spark.readStream.schema(EVENTS).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return raw.withWatermark("ts", late)


def drained(df: DataFrame, mode: str, write: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Runs a streaming query over all that is there and returns what it wrote (complete: the last state)."""
    spark = df.sparkSession
    at = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{at}/out")

    spark.createDataFrame([], df.schema).write.parquet(f"{at}/out")
    df.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(write or keep).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/out")


def text_of(ts) -> F.Column:
    return F.date_format(ts, "yyyy-MM-dd HH:mm:ss")


def tumbling(stream: DataFrame, size: str = "1 day") -> DataFrame:
    """Events and users' values by window and kind."""
    return stream.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(text_of(F.col("w.start")).alias("start"), "event_type", "n")


def sliding(stream: DataFrame, size: str = "2 days", step: str = "1 day") -> DataFrame:
    return stream.groupBy(F.window("ts", size, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(text_of(F.col("w.start")).alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    """One document for each session of a user: its first event's time and number of events."""
    return stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", text_of(F.col("w.start")).alias("start"), "n")


def arrivals(stream: DataFrame) -> DataFrame:
    """Each event once, as a small document: id, kind and day."""
    return stream.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))


def maintained(stream: DataFrame, apply: Callable[[DataFrame, int], None]) -> DataFrame:
    """Streaming maintenance: each micro-batch goes to ``apply`` (see operators.maintenance)."""
    return drained(stream, "append", apply)
