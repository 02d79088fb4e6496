"""Journeys from card taps: legs of one rider and day that follow each other closely."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def link(taps: DataFrame, max_gap: float = 45.0) -> DataFrame:
    """taps(user_id, day, service, board, alight, board_min, alight_min) -> journeys of consecutive legs.

    A leg starts a new journey when its rider boarded more than max_gap minutes after alighting last.  Per journey:
    user_id, day, o, d, start_min, minutes, signature (services in order, '>' between), pattern, n_legs.
    """
    day = Window.partitionBy("user_id", "day").orderBy("board_min", "service")
    fresh = F.coalesce((F.col("board_min") - F.lag("alight_min").over(day) > max_gap).cast("int"), F.lit(0))
    trips = taps.withColumn("fresh", fresh).withColumn("trip", F.sum("fresh").over(day.rowsBetween(Window.unboundedPreceding, 0)))
    legs = F.sort_array(F.collect_list(F.struct("board_min", "service", "board", "alight", "alight_min"))).alias("legs")
    j = trips.groupBy("user_id", "day", "trip").agg(legs).withColumn("last", F.element_at("legs", -1))
    return j.select(
        "user_id",
        "day",
        F.col("legs")[0]["board"].alias("o"),
        F.col("last.alight").alias("d"),
        F.col("legs")[0]["board_min"].alias("start_min"),
        F.round(F.col("last.alight_min") - F.col("legs")[0]["board_min"], 4).alias("minutes"),
        F.array_join("legs.service", ">").alias("signature"),
        F.array_join(F.transform("legs.service", lambda s: F.substring(s, 1, 1)), ">").alias("pattern"),
        F.size("legs").alias("n_legs"),
    )
