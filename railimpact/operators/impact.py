"""Impact labels: stay ratio and travel delay of affected pairs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def mean_minutes(minutes: str = "minutes") -> Column:
    """Mean at a resolution of a hundredth minute: whole-number sums, so the order of rows cannot move it."""
    return F.try_divide(F.sum(F.round(F.col(minutes) * 100).cast("long")), F.count(minutes) * 100)


def labels(journeys: DataFrame, past: DataFrame, regulars: DataFrame, affected: DataFrame, events: DataFrame) -> DataFrame:
    """Per event and affected pair with regular riders: riders_normal, riders_disrupted, stay_ratio, t_normal, t_disrupted, delay."""
    reg = regulars.join(F.broadcast(affected.select("event_id", "o", "d")), ["event_id", "o", "d"], "left_semi").select("event_id", "user_id", "o", "d")
    e = F.broadcast(events.selectExpr("event_id", "day AS day0", "slot AS slot0", "last_slot"))
    now = journeys.where("alternative").join(e, F.expr("day = day0 AND slot BETWEEN slot0 AND last_slot")).groupBy("event_id", "user_id", "o", "d").agg(mean_minutes().alias("minutes"))
    stay = reg.join(now, ["event_id", "user_id", "o", "d"], "left").groupBy("event_id", "o", "d").agg(F.count("*").alias("riders_normal"), F.count("minutes").alias("riders_disrupted"), mean_minutes().alias("t_disrupted"))
    normal = past.groupBy("event_id", "o", "d").agg(mean_minutes().alias("t_normal"))
    out = stay.join(normal, ["event_id", "o", "d"], "left")
    return out.select("event_id", "o", "d", "riders_normal", "riders_disrupted", F.round(F.try_divide("riders_disrupted", "riders_normal"), 6).alias("stay_ratio"), F.round("t_normal", 4).alias("t_normal"), F.round("t_disrupted", 4).alias("t_disrupted"), F.round(F.col("t_disrupted") - F.col("t_normal"), 4).alias("delay"))


def choice_summary(labels: DataFrame) -> DataFrame:
    """Shares of pairs with a stay ratio under one half and of delays under 50 minutes, by event."""
    return labels.groupBy("event_id").agg(F.round(F.avg((F.col("stay_ratio") < 0.5).cast("int")), 6).alias("low_stay_share"), F.round(F.avg((F.col("delay") < 50).cast("int")), 6).alias("short_delay_share"), F.count("*").alias("pairs"))


def working_days_before(events: DataFrame, days: int = 60) -> DataFrame:
    """(event_id, n_days): working days of each event's lookback, with or without journeys."""
    day = F.explode(F.sequence(F.col("day") - days, F.col("day") - 1)).alias("d")
    return events.select("event_id", day).where("d >= 0 AND d % 7 NOT IN (0, 6)").groupBy("event_id").agg(F.count("*").alias("n_days"))


def normal_ridership(past: DataFrame, events: DataFrame, days: int = 60) -> DataFrame:
    """Mean journeys a working day in the event's hours, by event and pair; days without a journey count as zero."""
    n = past.groupBy("event_id", "o", "d").agg(F.count("*").alias("trips"))
    return n.join(F.broadcast(working_days_before(events, days)), "event_id").select("event_id", "o", "d", F.round(F.try_divide("trips", "n_days"), 6).alias("daily"))


def normal_minutes(past: DataFrame, affected: DataFrame) -> DataFrame:
    """Mean normal minutes of affected pairs; a pair never travelled gets 4 + 2.5 a hop and observed = false."""
    t = past.groupBy("event_id", "o", "d").agg(mean_minutes().alias("t"))
    return affected.join(t, ["event_id", "o", "d"], "left").select("event_id", "o", "d", F.round(F.coalesce("t", 4 + 2.5 * F.col("d_normal")), 4).alias("minutes"), F.col("t").isNotNull().alias("observed"))


def labels_ridership(journeys: DataFrame, past: DataFrame, affected: DataFrame, events: DataFrame, days: int = 60) -> DataFrame:
    """Stay ratio on ridership: journeys of the event's hours over the mean of such hours before, by affected pair."""
    e = F.broadcast(events.selectExpr("event_id", "day AS day0", "slot AS slot0", "last_slot"))
    now = journeys.where("alternative").join(e, F.expr("day = day0 AND slot BETWEEN slot0 AND last_slot")).groupBy("event_id", "o", "d").agg(F.count("*").alias("n"))
    a = F.broadcast(affected.select("event_id", "o", "d"))
    j = normal_ridership(past, events, days).join(a, ["event_id", "o", "d"]).join(now, ["event_id", "o", "d"], "left")
    return j.select("event_id", "o", "d", "daily", F.coalesce("n", F.lit(0)).alias("disrupted"), F.round(F.try_divide(F.coalesce("n", F.lit(0)), "daily"), 5).alias("stay_ratio"))


def rider_choices(journeys: DataFrame, regulars: DataFrame, affected: DataFrame, events: DataFrame) -> DataFrame:
    """What each event's regular riders on affected pairs did: stay (the pair by another way), wait (the pair by rail later that day), mixed (another journey in the hours), leave."""
    reg = regulars.join(F.broadcast(affected.select("event_id", "o", "d")), ["event_id", "o", "d"], "left_semi").select("event_id", "user_id", "o", "d")
    e = F.broadcast(events.selectExpr("event_id", "day AS day0", "slot AS slot0", "last_slot"))
    j = journeys.join(e, F.expr("day = day0 AND slot >= slot0")).select("event_id", "user_id", F.col("o").alias("jo"), F.col("d").alias("jd"), "alternative", (F.col("slot") <= F.col("last_slot")).alias("during"))
    same = "(jo = o AND jd = d)"
    r = reg.join(j, ["event_id", "user_id"], "left").groupBy("event_id", "user_id", "o", "d").agg(F.expr(f"coalesce(bool_or({same} AND alternative AND during), false)").alias("stay"), F.expr(f"coalesce(bool_or({same} AND NOT alternative AND NOT during), false)").alias("later"), F.expr("coalesce(bool_or(during), false)").alias("moved"))
    return r.groupBy("event_id", F.expr("CASE WHEN stay THEN 'stay' WHEN later THEN 'wait' WHEN moved THEN 'mixed' ELSE 'leave' END").alias("choice")).agg(F.count("*").alias("riders"))


def affected_riders(regulars: DataFrame, affected: DataFrame) -> DataFrame:
    """Regular riders whose pair an event affects."""
    return regulars.join(affected.select("event_id", "o", "d", "kind"), ["event_id", "o", "d"]).select("event_id", "user_id", "o", "d", "kind")


def event_table(events: DataFrame, removed: DataFrame, counts: DataFrame, regulars: DataFrame, affected: DataFrame) -> DataFrame:
    """Per event: time, lines and links out of service, riders seen on affected pairs before it, and the regular ones."""
    pairs = affected.select("event_id", "o", "d")
    cut = removed.groupBy("event_id").agg(F.array_join(F.sort_array(F.collect_set(F.col("line").cast("string"))), ",").alias("lines"), F.count("*").alias("removed_links"))
    seen = counts.join(pairs, ["event_id", "o", "d"], "left_semi").select("event_id", "user_id").distinct().groupBy("event_id").agg(F.count("*").alias("affected_riders"))
    reg = affected_riders(regulars, affected).groupBy("event_id").agg(F.count("*").alias("regular_riders"))
    out = events.select("event_id", "day", "slot", "minutes").join(cut, "event_id").join(seen, "event_id", "left").join(reg, "event_id", "left")
    return out.fillna(0, ["affected_riders", "regular_riders"])
