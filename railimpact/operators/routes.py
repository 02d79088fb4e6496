"""Alternative routes: real ones from stayers, candidates by level-wise joins, similarity-weighted negatives."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def near_services(stops: DataFrame, stations: DataFrame, metres: float = 500.0) -> DataFrame:
    """(station_id, service, access, seq, x, y): services under the walking limit, with their nearest stop.

    Stations meet stops on grid cells of the limit's side, so the join is an equi-join.
    """
    cell = lambda c: F.floor(F.col(c) / metres)
    around = F.array(*[F.struct((cell("x") + i).alias("cx"), (cell("y") + j).alias("cy")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    s = stations.select("station_id", F.col("x").alias("sx"), F.col("y").alias("sy"), F.explode(around).alias("c")).select("station_id", "sx", "sy", "c.cx", "c.cy")
    p = stops.select("service", "seq", "x", "y", cell("x").alias("cx"), cell("y").alias("cy"))
    walk = F.sqrt((F.col("x") - F.col("sx")) ** 2 + (F.col("y") - F.col("sy")) ** 2)
    best = F.min(F.struct(F.round(walk, 4).alias("access"), "seq", "x", "y")).alias("m")
    return s.join(p, ["cx", "cy"]).where(walk < metres).groupBy("station_id", "service").agg(best).select("station_id", "service", "m.*")


def transfers(walks: DataFrame, stops: DataFrame) -> DataFrame:
    """(a, b, walk, sa, ax, ay, sb, bx, by): services with a transfer under the walking limit, and the shortest one."""
    s = stops.select("stop_id", F.col("service").alias("a"), F.col("seq").alias("sa"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    t = stops.select(F.col("stop_id").alias("to_stop"), F.col("service").alias("b"), F.col("seq").alias("sb"), F.col("x").alias("bx"), F.col("y").alias("by"))
    best = F.min(F.struct(F.col("metres").alias("walk"), "sa", "sb", "ax", "ay", "bx", "by")).alias("m")
    return walks.join(s, "stop_id").join(t, "to_stop").groupBy("a", "b").agg(best).select("a", "b", "m.*")


def link_metres(links: DataFrame, stations: DataFrame) -> DataFrame:
    """One row: the mean length of a rail link."""
    at = lambda k: stations.select(F.col("station_id").alias(k), F.col("x").alias(f"{k}x"), F.col("y").alias(f"{k}y"))
    long = F.sqrt((F.col("ux") - F.col("vx")) ** 2 + (F.col("uy") - F.col("vy")) ** 2)
    return links.join(at("u"), "u").join(at("v"), "v").agg(F.avg(long).alias("link_m"))


CANDIDATE = ("event_id", "o", "d", "signature", "n_legs", "walk_m", "rail_stops", "bus_stops", "detour", "leg_walks", "leg_stops")


def candidates(affected: DataFrame, near: DataFrame, change: DataFrame, rail: DataFrame, metre: DataFrame, max_detour: float = 1.5) -> DataFrame:
    """CANDIDATE rows of the patterns bus, bus-bus, rail-bus and bus-rail, each level one equi-join.

    rail(event_id, o, d, hops) is what an event leaves of the rail network, metre(link_m) one row.  Identity is the
    signature; a detour is the ride's length over that of the usual rail route.  leg_walks are metres to each leg's
    boarding stop, leg_stops the stations of each leg.
    """
    a = affected.select("event_id", "o", "d", "d_normal")
    side = lambda k, i: near.select(F.col("station_id").alias(k), F.col("service").alias(f"s{i}"), F.col("access").alias(f"w{i}"), F.col("seq").alias(f"q{i}"), F.col("x").alias(f"x{i}"), F.col("y").alias(f"y{i}"))
    flat = lambda x, y, u, v: f"sqrt(({x} - {u}) * ({x} - {u}) + ({y} - {v}) * ({y} - {v}))"

    def rows(df: DataFrame, signature: str, n: int, walk: str, hops: str, stops: str, ride: str, walks: str, by_leg: str) -> DataFrame:
        arrays = [f"transform(array({x}), v -> CAST(v AS DOUBLE)) AS {name}" for x, name in ((walks, "leg_walks"), (by_leg, "leg_stops"))]
        return df.selectExpr(*arrays, "event_id", "o", "d", "d_normal", f"{signature} AS signature", f"{n} AS n_legs", f"round({walk}, 4) AS walk_m", f"CAST({hops} AS DOUBLE) AS rail_stops", f"CAST({stops} AS DOUBLE) AS bus_stops", f"{ride} AS ride")

    start, end = a.join(side("o", 1), "o"), side("d", 2)
    direct = flat("x1", "y1", "x2", "y2")
    found = rows(start.join(end, "d").where("s1 = s2"), "concat('B', s1)", 1, "w1 + w2", "0", "abs(q1 - q2)", direct, "w1", "abs(q1 - q2)")
    two = start.join(change.withColumnRenamed("a", "s1").withColumnRenamed("b", "s2"), "s1").join(end, ["d", "s2"])
    ride = f"{flat('x1', 'y1', 'ax', 'ay')} + {flat('bx', 'by', 'x2', 'y2')}"
    found = found.unionByName(rows(two, "concat('B', s1, '>B', s2)", 2, "w1 + walk + w2", "0", "abs(q1 - sa) + abs(sb - q2)", ride, "w1, walk", "abs(q1 - sa), abs(sb - q2)"))
    from_o = a.join(rail.select("event_id", "o", F.col("d").alias("m"), "hops"), ["event_id", "o"]).where("m <> d")
    first = from_o.join(side("m", 1), "m").join(end, "d").where("s1 = s2")
    found = found.unionByName(rows(first.crossJoin(F.broadcast(metre)), "concat('R', o, '-', m, '>B', s1)", 2, "w1 + w2", "hops", "abs(q1 - q2)", f"hops * link_m + {direct}", "0, w1", "hops, abs(q1 - q2)"))
    to_d = a.join(rail.select("event_id", F.col("o").alias("m"), "d", "hops"), ["event_id", "d"]).where("m <> o")
    last = to_d.join(side("o", 1), "o").join(side("m", 2), "m").where("s1 = s2")
    found = found.unionByName(rows(last.crossJoin(F.broadcast(metre)), "concat('B', s1, '>R', m, '-', d)", 2, "w1 + w2", "hops", "abs(q1 - q2)", f"{direct} + hops * link_m", "w1, w2", "abs(q1 - q2), hops"))
    detour = F.round(F.col("ride") / (F.col("d_normal") * F.col("link_m")), 6)
    return found.crossJoin(F.broadcast(metre)).withColumn("detour", detour).where(F.col("detour") < max_detour).select(*CANDIDATE)


def observed(journeys: DataFrame, events: DataFrame, affected: DataFrame) -> DataFrame:
    """(event_id, user_id, o, d, signature): journeys begun in an event's hours on one of its affected pairs."""
    e = F.broadcast(events.selectExpr("event_id", "day AS day0", "slot AS slot0", "last_slot"))
    j = journeys.join(e, F.expr("day = day0 AND floor(start_min / 30) BETWEEN slot0 AND last_slot"))
    return j.join(affected.select("event_id", "o", "d"), ["event_id", "o", "d"], "left_semi").select("event_id", "user_id", "o", "d", "signature")


def _pattern():
    return F.regexp_replace("signature", "[0-9-]+", "")


def popular(cands: DataFrame, observed: DataFrame, top: int = 7) -> DataFrame:
    """Candidates of the `top` most travelled patterns (ties by name); patterns are few, whatever the data."""
    best = pattern_share(observed).orderBy(F.desc("n"), "pattern").limit(top).select("pattern")
    return cands.withColumn("pattern", _pattern()).join(best, "pattern", "left_semi").drop("pattern")


def learned_limits(cands: DataFrame, observed: DataFrame, q: float = 0.95) -> DataFrame:
    """One row of the q-quantiles over travelled candidates, one value a journey: longest walk between legs, detour."""
    walk = F.array_max(F.slice("leg_walks", 2, 8))
    j = observed.join(cands.select("event_id", "o", "d", "signature", walk.alias("walk"), "detour"), ["event_id", "o", "d", "signature"])
    at = lambda c: F.round(F.percentile(c, F.lit(q)), 6)
    return j.agg(F.count("*").alias("journeys"), at("walk").alias("walk_limit"), at("detour").alias("detour_limit"))


def pattern_share(routes: DataFrame) -> DataFrame:
    """Popularity of mode patterns, with share and cumulative share."""
    n = routes.select(_pattern().alias("pattern")).groupBy("pattern").agg(F.count("*").alias("n"))
    every = Window.partitionBy()
    order = Window.orderBy(F.desc("n"), "pattern").rowsBetween(Window.unboundedPreceding, 0)
    return n.select("pattern", "n", F.round(F.col("n") / F.sum("n").over(every), 6).alias("share"), F.round(F.sum("n").over(order) / F.sum("n").over(every), 6).alias("cumulative"))


def labelled(cands: DataFrame, real: DataFrame) -> DataFrame:
    """Candidates and real routes, with label 1 for real ones; a real route that is no candidate has no walk_m."""
    r = real.select("event_id", "o", "d", "signature").distinct().withColumn("real", F.lit(1))
    j = cands.join(r, ["event_id", "o", "d", "signature"], "full").withColumn("label", F.coalesce("real", F.lit(0))).drop("real")
    return j.withColumn("n_legs", F.coalesce("n_legs", F.size(F.split("signature", ">"))))


def imbalance(rows: DataFrame) -> DataFrame:
    """Per event: candidates, real routes, those of them that were not generated, pairs and real routes a pair."""
    outside = F.count_if((F.col("label") == 1) & F.col("walk_m").isNull()).alias("outside")
    g = rows.groupBy("event_id").agg(F.count("walk_m").alias("candidates"), F.sum("label").alias("real"), outside, F.countDistinct("o", "d").alias("pairs"))
    return g.withColumn("real_per_pair", F.round(F.try_divide("real", "pairs"), 6))


#: The five similarity dimensions: transfers, rail stations, bus stations, waiting, walking.
PROFILE = ("transfers", "rail_stops", "bus_stops", "wait", "walk_m")


def profile(rows: DataFrame, headways: DataFrame, affected: DataFrame, rail_wait: tuple[float, float] = (2.0, 6.0)) -> DataFrame:
    """Route features: waits summed over legs, stations by kind of leg, the usual route's hops (span), and PROFILE
    scaled to [0, 1] per event.  Rail legs wait rail_wait; what is unknown of a real route counts as 0."""
    key = ["event_id", "o", "d", "signature"]
    legs = rows.select(*key, F.explode(F.split("signature", ">")).alias("service")).join(headways, "service", "left")
    low, high = (F.sum(F.coalesce(c, F.lit(w))) for c, w in (("wait_low", rail_wait[0]), ("wait_high", rail_wait[1])))
    r = rows.join(legs.groupBy(*key).agg(low.alias("wait_low"), high.alias("wait")), key)
    r = r.join(affected.select("event_id", "o", "d", F.col("d_normal").cast("double").alias("span")), ["event_id", "o", "d"])
    r = r.withColumns({"transfers": (F.col("n_legs") - 1).cast("double"), **{c: F.coalesce(c, F.lit(0.0)) for c in ("walk_m", "rail_stops", "bus_stops")}})
    w = Window.partitionBy("event_id")
    unit = lambda c: F.coalesce(F.try_divide(F.col(c) - F.min(c).over(w), F.max(c).over(w) - F.min(c).over(w)), F.lit(0.0))
    return r.withColumn("unit", F.array(*[unit(c) for c in PROFILE]))


def max_cosine(rows: DataFrame) -> DataFrame:
    """Each candidate's largest cosine with a real route of its pair (0 without one)."""
    real = rows.where("label = 1").groupBy("event_id", "o", "d").agg(F.collect_list("unit").alias("reals"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    cos = lambda a, b: F.coalesce(F.try_divide(dot(a, b), F.sqrt(dot(a, a) * dot(b, b))), F.lit(0.0))
    j = rows.join(real, ["event_id", "o", "d"], "left")
    return j.withColumn("similarity", F.coalesce(F.array_max(F.transform("reals", lambda b: cos(F.col("unit"), b))), F.lit(0.0))).drop("reals")


def negatives(rows: DataFrame, ratio: int, seed: int, power: float = 1.0) -> DataFrame:
    """Per pair `ratio` negatives, likelier the more similar they are: the smallest exponential keys of a hash of the row."""
    u = (F.pmod(F.xxhash64(F.lit(seed), "event_id", "o", "d", "signature"), F.lit(1 << 30)) + F.lit(0.5)) / float(1 << 30)
    key = -F.log(u) / F.pow(F.greatest("similarity", F.lit(1e-6)), F.lit(power))
    w = Window.partitionBy("event_id", "o", "d").orderBy(key, "signature")
    return rows.where("label = 0").withColumn("r", F.row_number().over(w)).where(F.col("r") <= ratio).drop("r")
