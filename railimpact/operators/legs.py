"""Route features by service, concatenated leg after leg, and their statistics by number of legs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Per service: shortest and longest wait, walk to it, rail or not, stations, usual boardings and alightings, other
#: services near its boarding station.  Per route: services, boardings of the first, stations of the usual route.
PER_LEG, PER_ROUTE = 8, 3
LENGTHS = (1, 2)
KEY = ["event_id", "o", "d", "signature"]


def width(n: int) -> int:
    return PER_LEG * n + PER_ROUTE


def station_riders(past: DataFrame, days: int = 60) -> DataFrame:
    """(event_id, station, boardings, alightings): daily means in the event's hours over the days before it."""
    ends = F.explode(F.array(F.struct(F.col("o").alias("station"), F.lit(1).alias("b"), F.lit(0).alias("a")), F.struct(F.col("d").alias("station"), F.lit(0).alias("b"), F.lit(1).alias("a"))))
    rows = past.select("event_id", ends.alias("e")).groupBy("event_id", "e.station")
    return rows.agg((F.sum("e.b") / days).alias("boardings"), (F.sum("e.a") / days).alias("alightings"))


def legs(rows: DataFrame, headways: DataFrame, riders: DataFrame, near: DataFrame, rail_wait: tuple[float, float] = (2.0, 6.0)) -> DataFrame:
    """One row a leg: KEY, k and f, the PER_LEG features; what does not apply or is not known counts as 0.

    A bus leg's boarding station is the journey's first station or where the rail leg before it ended; likewise its
    alighting station.
    """
    s = rows.select(*KEY, "leg_walks", "leg_stops", F.split("signature", ">").alias("s")).select("*", F.posexplode("s").alias("k", "service"))
    first = lambda c: F.regexp_extract(c, "^R([0-9]+)-", 1).try_cast("long")
    last = lambda c: F.regexp_extract(c, "-([0-9]+)$", 1).try_cast("long")
    rail = F.col("service").startswith("R")
    board = F.when(rail, first("service")).when(F.col("k") == 0, F.col("o")).otherwise(last(F.get("s", F.col("k") - 1)))
    alight = F.when(rail, last("service")).when(F.col("k") == F.size("s") - 1, F.col("d")).otherwise(first(F.get("s", F.col("k") + 1)))
    s = s.withColumns({"rail": rail, "board": board, "alight": alight}).join(headways, "service", "left")
    s = s.join(riders.select("event_id", F.col("station").alias("board"), "boardings"), ["event_id", "board"], "left")
    s = s.join(riders.select("event_id", F.col("station").alias("alight"), "alightings"), ["event_id", "alight"], "left")
    around = near.groupBy(F.col("station_id").alias("board")).agg(F.collect_set(F.concat(F.lit("B"), "service")).alias("around"))
    s = s.join(around, "board", "left")
    wait = lambda c, w: F.coalesce(c, F.when(F.col("rail"), F.lit(w)))
    others = F.size(F.array_except("around", F.array("service")))
    each = [wait("wait_low", rail_wait[0]), wait("wait_high", rail_wait[1]), F.get("leg_walks", "k"), F.col("rail"), F.get("leg_stops", "k"), F.col("boardings"), F.col("alightings"), F.when(F.col("around").isNotNull(), others)]
    return s.select(*KEY, "k", F.array(*[F.coalesce(x.cast("double"), F.lit(0.0)) for x in each]).alias("f"))


def route_vectors(rows: DataFrame, leg: DataFrame, affected: DataFrame) -> DataFrame:
    """rows with v: the legs' features in order, then those of the route."""
    of = leg.groupBy(*KEY).agg(F.sort_array(F.collect_list(F.struct("k", "f"))).alias("l"))
    j = rows.join(of, KEY).join(affected.select("event_id", "o", "d", F.col("d_normal").alias("usual")), KEY[:3])
    whole = F.array(F.size("l").cast("double"), F.col("l")[0]["f"][5], F.col("usual").cast("double"))
    return j.withColumn("v", F.concat(F.flatten("l.f"), whole)).drop("l", "usual")


def od_points(routes: DataFrame) -> DataFrame:
    """(event_id, o, d, f): least, mean and largest of every component of v by number of legs, groups in ascending
    length, zeros where a pair has no route of a length."""
    aggs = []
    for n in LENGTHS:
        for i in range(width(n)):
            own = F.when(F.col("n_legs") == n, F.col("v")[i])
            aggs += [F.coalesce(f(own), F.lit(0.0)).alias(f"{n}_{i}_{f.__name__}") for f in (F.min, F.avg, F.max)]
    g = routes.groupBy("event_id", "o", "d").agg(*aggs)
    return g.select("event_id", "o", "d", F.array(*[F.round(F.col(f"`{c}`"), 9) for c in g.columns[3:]]).alias("f"))
