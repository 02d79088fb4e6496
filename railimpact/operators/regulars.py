"""Regular commuters: who has one dominant pair in an event's hours over a past period."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def lookback(journeys: DataFrame, events: DataFrame, days: int = 60) -> DataFrame:
    """Journeys in the event's slots over the days before it: one scan for all events, the few events broadcast."""
    e = F.broadcast(events.selectExpr("event_id", "day AS day0", "slot AS slot0", "last_slot"))
    return journeys.join(e, F.expr(f"day < day0 AND day >= day0 - {days} AND slot BETWEEN slot0 AND last_slot")).drop("day0", "slot0", "last_slot")


def od_counts(past: DataFrame) -> DataFrame:
    return past.groupBy("event_id", "user_id", "o", "d").agg(F.count("*").alias("m"))


def dominant(counts: DataFrame) -> DataFrame:
    """Per event and user: the most frequent pair (ties: smallest), its count, the total and the entropy."""
    top = F.max(F.struct("m", (-F.col("o")).alias("o"), (-F.col("d")).alias("d")))
    g = counts.groupBy("event_id", "user_id").agg(top.alias("top"), F.sum("m").alias("total"), F.count("*").alias("n_od"), F.sort_array(F.collect_list("m")).alias("ms"))
    entropy = F.aggregate("ms", F.lit(0.0), lambda acc, m: acc - m / F.col("total") * F.log(m / F.col("total")))
    return g.select("event_id", "user_id", (-F.col("top.o")).alias("o"), (-F.col("top.d")).alias("d"), F.col("top.m").alias("m_h"), "total", "n_od", F.round(entropy, 9).alias("entropy"))


def frequent(users: DataFrame, eps: int = 5, share: float = 0.5) -> DataFrame:
    return users.where(F.col("m_h") >= F.greatest(F.col("total") * share, F.lit(eps)))


def trim_entropy(users: DataFrame, frac: float = 0.25) -> DataFrame:
    """Drop the floor(frac*n) users of largest entropy among those of one event and m_h; ties by larger user_id.

    Ranks come from a histogram of entropies, so no task ever sorts a cluster: only the users at the cutting
    entropy are ranked among themselves.
    """
    cell = users.groupBy("event_id", "m_h", "entropy").agg(F.count("*").alias("c"))
    up = Window.partitionBy("event_id", "m_h").orderBy(F.desc("entropy"))
    cell = cell.withColumn("above", F.coalesce(F.sum("c").over(up.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    cell = cell.withColumn("cut", F.floor(frac * F.sum("c").over(Window.partitionBy("event_id", "m_h"))))
    cell = cell.select("event_id", "m_h", "entropy", (F.col("cut") - F.col("above")).alias("drop_here"), "c")
    j = users.join(cell, ["event_id", "m_h", "entropy"]).where("drop_here < c")
    edge = j.where("drop_here > 0").withColumn("r", F.row_number().over(Window.partitionBy("event_id", "m_h", "entropy").orderBy(F.desc("user_id")))).where("r > drop_here")
    return j.where("drop_here <= 0").select(*users.columns).unionByName(edge.select(*users.columns))


def identify(journeys: DataFrame, events: DataFrame, days: int = 60, eps: int = 5, share: float = 0.5, frac: float = 0.25) -> DataFrame:
    return trim_entropy(frequent(dominant(od_counts(lookback(journeys, events, days))), eps, share), frac)
