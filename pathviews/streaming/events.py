"""Event streams: counts by event-time windows, repeats dropped, each run over all that has arrived."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import shared_folder

DELAY = "1 hour"


def event_stream(spark: SparkSession, sf_dir: str, delay: str = DELAY) -> DataFrame:
    """Rows of the events table as a stream, with event time `at` and a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)


def window_counts(stream: DataFrame, span: str, slide: str | None = None) -> DataFrame:
    """(start, event_type, n) by tumbling windows, or sliding ones if slide is given."""
    return stream.groupBy(F.window("at", span, slide).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(stream: DataFrame, gap: str) -> DataFrame:
    """(start, user_id, n) of each user's sessions, which end after a gap without events."""
    return stream.groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def without_repeats(stream: DataFrame, *keys: str) -> DataFrame:
    """The first row of each key; a key is forgotten once the watermark has passed it."""
    return stream.dropDuplicatesWithinWatermark(list(keys))


def run_now(frame: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there and give its rows.  A batch that is run again replaces its own rows."""
    spark = frame.sparkSession
    path = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows" if mode == "complete" else f"{path}/rows/batch={number}")

    started = frame.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{path}/state").foreachBatch(write).start()
    started.awaitTermination()
    return spark.read.schema(frame.schema).parquet(f"{path}/rows").select(*frame.columns)
