"""Event streams: the same transforms for streams and for their batch twins.

Times are cast to TIMESTAMP before a watermark, which the type without time zone can't carry.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqphrase.sources.tables import scratch, stream_table, table


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stream_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def event_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, length: str = "1 day") -> DataFrame:
    return _windowed(events, F.window("ts", length))


def sliding(events: DataFrame, length: str = "2 days", step: str = "1 day") -> DataFrame:
    return _windowed(events, F.window("ts", length, step))


def _windowed(events: DataFrame, window) -> DataFrame:
    counted = events.groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("cnt"), F.round(F.sum("value"), 2).alias("value"))
    return counted.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "event_type", "cnt", "value")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    counted = events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("cnt"))
    return counted.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "user_id", "cnt")


def distinct_events(events: DataFrame, within: str = "1 day") -> DataFrame:
    """First arrival of each event id within the watermark."""
    return events.withWatermark("ts", within).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def replayed(rows: DataFrame, slot: str, slots: int, transform) -> DataFrame:
    """Rows that ``transform`` appends when the slots of ``rows`` arrive one after another.

    Each slot's files are put into a watched folder and the stream runs until they are done, as often as
    there are slots; state and watermark live on in the checkpoint between the runs, as over a restart.
    """
    spark, kept = rows.sparkSession, rows.drop(slot)
    source, sink, marks = (scratch(spark, f"replay-{part}") for part in ("source", "rows", "marks"))
    for k in range(slots):
        rows.where(F.col(slot) == k).drop(slot).write.mode("append").parquet(source)
        out = transform(spark.readStream.schema(kept.schema).parquet(source))
        out.writeStream.outputMode("append").format("parquet").option("path", sink).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(out.schema).parquet(sink)


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs what is available into Parquet files (append) or a memory table (other modes) and gives the rows."""
    spark = stream.sparkSession
    name = "stream_" + uuid.uuid4().hex
    marks = scratch(spark, "stream-marks")
    if mode == "append":
        path = scratch(spark, "stream-rows")
        stream.writeStream.outputMode("append").format("parquet").option("path", path).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)
