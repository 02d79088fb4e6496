"""Disruption announcements as lines of text, and the parser that reads them back."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def announced(events: DataFrame, removed: DataFrame) -> DataFrame:
    """(line_text): one sentence an event, with its date, hour, duration and lines."""
    lines = removed.groupBy("event_id").agg(F.array_join(F.sort_array(F.collect_set("line")), "+").alias("lines"))
    e = events.join(lines, "event_id").withColumn("date", F.date_add(F.lit("1995-01-01").cast("date"), F.col("day")))
    return e.select(F.format_string("[%d] %s %02d:%02d line %s closed for %d min", "event_id", F.col("date").cast("string"), F.expr("slot div 2"), F.expr("slot % 2 * 30"), "lines", "minutes").alias("line_text"))


def parsed(lines: DataFrame) -> DataFrame:
    """(event_id, day, slot, minutes, lines) of lines that read as announcements; others go."""
    pattern = r"^\[(\d+)\] (\d{4}-\d{2}-\d{2}) (\d{2}):(\d{2}) line ([0-9+]+) closed for (\d+) min$"
    part = lambda i: F.regexp_extract("line_text", pattern, i)
    ok = lines.where(F.col("line_text").rlike(pattern))
    return ok.select(part(1).cast("int").alias("event_id"), F.datediff(part(2).cast("date"), F.lit("1995-01-01").cast("date")).alias("day"), (part(3).cast("int") * 2 + F.floor(part(4).cast("int") / 30)).cast("int").alias("slot"), part(6).cast("int").alias("minutes"), part(5).alias("lines"))
