"""Live ridership on Structured Streaming."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def tap_stream(spark: SparkSession, landing: str, schema) -> DataFrame:
    """Taps from a landing folder; the zone-less event time becomes a timestamp, which watermarks need."""
    return spark.readStream.schema(schema).parquet(landing).withColumn("t", F.col("ts").cast("timestamp"))


def boardings(taps: DataFrame, late: str = "10 minutes", span: str = "30 minutes", slide: str | None = None) -> DataFrame:
    """Boardings per stop in tumbling (or sliding) windows; works on batch and stream alike."""
    b = taps.where("event_type IN ('click', 'view')").withColumn("stop", F.get_json_object("props", "$.k").cast("int") % 25)
    if b.isStreaming:
        b = b.withWatermark("t", late)
    w = F.window("t", span, slide) if slide else F.window("t", span)
    return b.groupBy(w.alias("w"), "stop").agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("start_s"), "stop", "n")


def sessions(taps: DataFrame, gap: str = "45 minutes", late: str = "10 minutes") -> DataFrame:
    """Journeys online: a user's taps without a gap."""
    b = taps.withWatermark("t", late) if taps.isStreaming else taps
    return b.groupBy("user_id", F.session_window("t", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.unix_seconds("w.start").alias("start_s"), "n")


def distinct_taps(taps: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Each event_id once, remembered no longer than the watermark."""
    return taps.withWatermark("t", late).dropDuplicatesWithinWatermark(["event_id"])


def appended(spark: SparkSession, stream: DataFrame, place: str) -> DataFrame:
    """Run to the end of the landed files into Parquet (append) and read the table."""
    stream.writeStream.format("parquet").option("checkpointLocation", f"{place}-state").outputMode("append").trigger(availableNow=True).start(place).awaitTermination()
    return spark.read.schema(stream.schema).parquet(place)


def upserted(spark: SparkSession, stream: DataFrame, place: str, keys: list[str]) -> DataFrame:
    """Run to the end in update mode; every batch overwrites its own folder, so a repeated batch changes nothing."""

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{place}/batch={number}")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{place}-state").outputMode("update").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(place)
    others = [c for c in rows.columns if c not in (*keys, "batch")]
    last = rows.groupBy(*keys).agg(F.max(F.struct("batch", *others)).alias("last"))
    return last.select(*keys, *[F.col(f"last.{c}").alias(c) for c in others])
