"""queries(): name -> callable(spark, sf_dir)."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .operators import access, evaluate, impact, legs, methods, network, plane, regulars, routes
from .plans.context import Context
from .sources import fixtures
from .streaming import live
from .surrounding import QUERIES as SURROUNDING

QUERIES = {}


def query(f):
    QUERIES[f.__name__] = lambda spark, sf_dir: f(Context(spark, sf_dir))
    return f


def raw(name):
    return lambda c: fixtures.table(c.spark, c.sf_dir, name)


@query
def net_links(c):
    return c.links


@query
def hop_normal(c):
    return c.hops


@query
def hop_normal_frontier(c):
    return network.hop_distances_frontier(c.links.select(F.lit(0).alias("event_id"), "u", "v"), 8).select("o", "d", "hops")


@query
def hop_disrupted(c):
    return c.disrupted_hops


@query
def affected_ods(c):
    return c.affected


@query
def affected_ods_lambda10(c):
    return c.affected_at(10)


@query
def major_events(c):
    return network.major_events(c.reports).select("event_id", "day", "slot", "minutes")


@query
def event_summary(c):
    cut = fixtures.removed_links(c.spark, c.sf_dir).groupBy("event_id").agg(F.count("*").alias("removed_links"))
    pairs = c.affected.groupBy("event_id").agg(F.count("*").alias("affected_pairs"), F.count_if(F.col("kind") == "cut").alias("cut_pairs"))
    reg = c.regulars.groupBy("event_id").agg(F.count("*").alias("regular_riders"))
    return c.main_events.select("event_id", "day", "slot", "minutes").join(cut, "event_id").join(pairs, "event_id").join(reg, "event_id", "left")


@query
def tap_trips(c):
    return fixtures.base_journeys(c.spark, c.sf_dir, c.hops).withColumn("minutes", F.round("minutes", 4))


@query
def journeys_with_events(c):
    return c.journeys.withColumn("minutes", F.round("minutes", 4))


@query
def od_counts(c):
    return c.counts


@query
def dominant_od(c):
    return regulars.dominant(c.counts).drop("entropy")


@query
def regulars_frequency(c):
    return regulars.frequent(regulars.dominant(c.counts)).select("event_id", "user_id", "o", "d", "m_h", "total")


@query
def regulars_final(c):
    return c.regulars.select("event_id", "user_id", "o", "d", "m_h", "total")


@query
def labels_commuters(c):
    return c.labels


@query
def choice_summary(c):
    return impact.choice_summary(c.labels)


@query
def event_share(c):
    return evaluate.event_share(c.labels)


@query
def mae_average_const(c):
    return evaluate.mae_average(evaluate.constant_errors(c.labels))


@query
def mae_worst_const(c):
    return evaluate.mae_worst(evaluate.constant_errors(c.labels))


@query
def mae_average_rule(c):
    return evaluate.mae_average(c.fixture_errors)


@query
def mae_worst_rule(c):
    return evaluate.mae_worst(c.fixture_errors)


@query
def error_profile(c):
    return evaluate.error_profile(c.fixture_errors)


@query
def stability_cdf(c):
    return evaluate.stability_cdf(c.fixture_errors)


@query
def voronoi_stops(c):
    return access.nearest_station(fixtures.bus_stops(c.spark, c.sf_dir), fixtures.stations(c.spark, c.sf_dir))


@query
def bus_rides(c):
    return access.bus_rides(fixtures.bus_stops(c.spark, c.sf_dir))


@query
def walk_edges(c):
    return access.walk_edges(fixtures.bus_stops(c.spark, c.sf_dir))


@query
def filter_window(c):
    return c.journeys.where("slot BETWEEN 14 AND 17 AND NOT alternative").groupBy("slot").agg(F.count("*").alias("n"))


@query
def join_broadcast_star(c):
    return fixtures.base_journeys(c.spark, c.sf_dir, c.hops).groupBy("o", "d").agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("users"))


@query
def agg_hash(c):
    return raw("lineitem")(c).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("sum_qty"), F.round(F.avg("l_discount"), 6).alias("avg_disc"), F.min("l_shipdate").cast("date").alias("first_ship"))


@query
def agg_cube(c):
    g = raw("part")(c).cube("p_brand", "p_size").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))
    return g


@query
def agg_percentile(c):
    return raw("events")(c).groupBy("event_type").agg(F.round(F.percentile("value", F.lit(0.5)), 6).alias("median"), F.round(F.stddev_samp("value"), 6).alias("sd"))


@query
def join_asof(c):
    """For each `error` of a user the latest earlier `signup`: a union and one window instead of a range join."""
    e = raw("events")(c)
    seen = e.where("event_type IN ('error', 'signup')").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(Window.unboundedPreceding, -1)
    at = F.max(F.when(F.col("event_type") == "signup", F.col("us"))).over(w)
    return seen.withColumn("signup_us", at).where("event_type = 'error'").select("event_id", "user_id", "signup_us")


@query
def win_session(c):
    e = raw("events")(c).withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("s", "event_id")
    gap = (F.col("s") - F.lag("s").over(w) > 1800).cast("int")
    run = e.withColumn("gap", F.coalesce(gap, F.lit(0))).withColumn("session", F.sum("gap").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return run.groupBy("user_id").agg((F.max("session") + 1).alias("sessions"), F.count("*").alias("n"))


@query
def win_share(c):
    n = c.affected.groupBy("event_id", "kind").agg(F.count("*").alias("n"))
    return n.withColumn("share", F.round(F.col("n") / F.sum("n").over(Window.partitionBy("event_id")), 6))


@query
def topk_per_group(c):
    n = raw("orders")(c).groupBy("o_custkey").agg(F.count("*").alias("n")).join(raw("customer")(c), F.expr("o_custkey = c_custkey"))
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("n"), "o_custkey")
    return n.withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "o_custkey", "n", "r")


def _pairs(c, event):
    return c.affected.where(F.col("event_id") == event).select("o", "d")


@query
def set_intersect(c):
    return _pairs(c, 1).intersect(_pairs(c, 4))


@query
def set_except(c):
    return _pairs(c, 4).exceptAll(_pairs(c, 1))


@query
def set_union(c):
    return _pairs(c, 2).union(_pairs(c, 5)).distinct()


@query
def gen_sequence(c):
    return c.reports.where("last_slot >= slot").select("event_id", F.explode(F.sequence("slot", "last_slot")).alias("slot"))


@query
def near_services(c):
    return c.near.select("station_id", "service", "access")


@query
def candidate_routes(c):
    return c.candidates.drop("leg_walks", "leg_stops")


@query
def candidates_top7(c):
    """Candidates of the seven most travelled patterns."""
    return routes.popular(c.candidates, c.observed, 7).select("event_id", "o", "d", "signature")


@query
def candidates_top2(c):
    return routes.popular(c.candidates, c.observed, 2).select("event_id", "o", "d", "signature")


@query
def learned_limits(c):
    return routes.learned_limits(c.candidates, c.observed)


@query
def sweep_detour(c):
    """Candidates by event under several detour limits, counted in one pass."""
    n = [F.count_if(F.col("detour") < x).alias(f"below_{x}".replace(".", "_")) for x in (1.1, 1.25, 1.5, 2.0)]
    return c.candidates_at(max_detour=2.0).groupBy("event_id").agg(*n)


@query
def sweep_walk(c):
    """Candidates by event under several walking limits."""
    each = [c.candidates_at(metres=float(m)).groupBy("event_id").agg(F.count("*").alias("n")).select(F.lit(m).alias("metres"), "event_id", "n") for m in (300, 500)]
    return each[0].unionByName(each[1])


@query
def sweep_trim(c):
    """Regular riders by event and share cut from each cluster."""
    freq = regulars.frequent(regulars.dominant(c.counts))
    each = [regulars.trim_entropy(freq, f).groupBy("event_id").agg(F.count("*").alias("riders")).select(F.lit(f).alias("cut"), "event_id", "riders") for f in (0.0, 0.25, 0.5)]
    return each[0].unionByName(each[1]).unionByName(each[2])


@query
def sweep_min_trips(c):
    """Frequent riders by event under several least counts, in one pass."""
    n = [F.count_if(F.col("m_h") >= F.greatest(F.col("total") * 0.5, F.lit(e))).alias(f"eps_{e}") for e in (2, 5, 10)]
    return regulars.dominant(c.counts).groupBy("event_id").agg(*n)


@query
def trip_regions(c):
    """Bus rides by the stations in whose regions they begin and end."""
    region = access.nearest_station(c.stops, fixtures.stations(c.spark, c.sf_dir))
    return access.trip_regions(access.bus_rides(c.stops), region).groupBy("o", "d").agg(F.count("*").alias("rides"))


@query
def affected_riders(c):
    return impact.affected_riders(c.regulars, c.affected)


@query
def event_table(c):
    return impact.event_table(c.main_events, c.removed, c.counts, c.regulars, c.affected)


@query
def station_riders(c):
    r = legs.station_riders(c.past)
    return r.select("event_id", "station", F.round("boardings", 6).alias("boardings"), F.round("alightings", 6).alias("alightings"))


@query
def leg_points(c):
    """Statistics of the concatenated leg features by pair: one row a component of the point."""
    p = legs.od_points(c.with_vectors(c.labelled_routes))
    return p.select("event_id", "o", "d", F.posexplode("f").alias("i", "x"))


@query
def real_routes(c):
    return c.observed


@query
def journeys_linked(c):
    return c.linked.select("user_id", "day", "o", "d", "minutes", "signature", "pattern", "n_legs")


@query
def pattern_share(c):
    return routes.pattern_share(c.observed)


@query
def route_imbalance(c):
    return routes.imbalance(c.labelled_routes)


@query
def route_similarity(c):
    return c.profiled.select("event_id", "o", "d", "signature", "label", F.round("similarity", 6).alias("similarity"))


@query
def negatives_weighted(c):
    return routes.negatives(c.profiled, 3, 7).select("event_id", "o", "d", "signature", F.round("similarity", 6).alias("similarity"))


@query
def negatives_uniform(c):
    return routes.negatives(c.profiled, 3, 7, power=0.0).select("event_id", "o", "d", "signature", F.round("similarity", 6).alias("similarity"))


@query
def features_event(c):
    return c.event_points.select("event_id", "o", "d", F.array_join(F.transform("f", lambda x: x.cast("int").cast("string")), ",").alias("f"))


@query
def od_points(c):
    return legs.od_points(c.with_vectors(c.labelled_routes))


@query
def domain_plane(c):
    return c.planes


@query
def domain_overlap(c):
    return plane.overlap(c.planes)


@query
def predict_onset(c):
    """Event 1 as just announced, learned from the others."""
    return methods.at_onset(*c.method_tables, 1)


@query
def route_quality(c):
    found = c.method_tables[1]
    return methods.route_quality(methods.selected(found, fixtures.MAIN_EVENTS), found)


@query
def largest_event_errors(c):
    """Mean errors of the methods on the event with most affected pairs, learned from the others."""
    points, found = c.method_tables
    most = points.groupBy("event_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "event_id").limit(1).select("event_id")
    errors = methods.leave_one_out(points.where("stay_ratio IS NOT NULL"), found, fixtures.MAIN_EVENTS, 1)
    g = errors.join(F.broadcast(most), "event_id", "left_semi").groupBy("event_id", "method", "metric")
    return g.agg(F.round(F.avg("ae"), 6).alias("mae"), F.count("*").alias("pairs"))


@query
def method_errors(c):
    """Five methods and the constant, six events, one round (rounds is a parameter of the operator)."""
    return c.errors(1)


@query
def method_summary(c):
    return methods.summary(c.errors(1))


@query
def method_profile(c):
    """Spread of the methods' errors by event, stay ratio."""
    return evaluate.error_profile(c.errors(1).where("metric = 'stay_ratio'"))


@query
def method_stability(c):
    """Deviation and quartile distance of the rounds' errors, stay ratio, two rounds."""
    return evaluate.stability_spread(c.errors(2).where("metric = 'stay_ratio'"))


@query
def stream_boardings_batch(c):
    """The batch form of the live boardings; a test holds the stream against it."""
    return live.boardings(raw("events")(c).withColumn("t", F.col("ts").cast("timestamp")))


for _f in SURROUNDING.values():
    query(_f)
