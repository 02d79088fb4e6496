"""Stops, their regions, bus rides and walks between stops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def nearest_station(stops: DataFrame, stations: DataFrame) -> DataFrame:
    """Each stop's Voronoi cell.  Stations are a city's (bounded), so they are broadcast."""
    s = F.broadcast(stations.select("station_id", F.col("x").alias("sx"), F.col("y").alias("sy")))
    gap = F.round((F.col("x") - F.col("sx")) ** 2 + (F.col("y") - F.col("sy")) ** 2, 6)
    return stops.crossJoin(s).groupBy("stop_id").agg(F.min(F.struct(gap.alias("gap"), "station_id")).alias("m")).select("stop_id", F.col("m.station_id").alias("station_id"))


def bus_rides(stops: DataFrame) -> DataFrame:
    """Ordered stop pairs of one service, both directions."""
    a = stops.select("service", F.col("stop_id").alias("board"), F.col("seq").alias("i"))
    b = stops.select("service", F.col("stop_id").alias("alight"), F.col("seq").alias("j"))
    return a.join(b, "service").where("i <> j").select("service", "board", "alight", F.abs(F.col("i") - F.col("j")).alias("n_stops"))


def walk_edges(stops: DataFrame, metres: float = 500.0) -> DataFrame:
    """Stop pairs of different services under a walking distance, through an equi-join on grid cells of that side."""
    cell = lambda c: F.floor(F.col(c) / metres)
    a = stops.select("service", "stop_id", "x", "y", cell("x").alias("cx"), cell("y").alias("cy"))
    around = F.array(*[F.struct((F.col("cx") + i).alias("cx"), (F.col("cy") + j).alias("cy")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    b = a.select(F.col("service").alias("to_service"), F.col("stop_id").alias("to_stop"), F.col("x").alias("tx"), F.col("y").alias("ty"), F.explode(around).alias("c")).select("to_service", "to_stop", "tx", "ty", "c.cx", "c.cy")
    walk = F.sqrt((F.col("x") - F.col("tx")) ** 2 + (F.col("y") - F.col("ty")) ** 2)
    return a.join(b, ["cx", "cy"]).where((F.col("service") != F.col("to_service")) & (walk < metres)).select("stop_id", "to_stop", F.round(walk, 4).alias("metres"))


def trip_regions(trips: DataFrame, region: DataFrame) -> DataFrame:
    """trips(board, alight, ...) with the stations o and d in whose regions they begin and end."""
    at = lambda stop, name: region.select(F.col("stop_id").alias(stop), F.col("station_id").alias(name))
    return trips.join(at("board", "o"), "board").join(at("alight", "d"), "alight")
