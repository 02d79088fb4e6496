"""Queries of the operators around the methods: sources, sinks, joins, aggregates, windows, functions, checks.

Each takes a Context; `surrounding_oracles.py` holds the SQL twins under the same names.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .operators import announcements, impact, network
from .plans.tables import folder
from .sources import fixtures
from .streaming import live

QUERIES = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def query(f):
    QUERIES[f.__name__] = f
    return f


def raw(c, name: str) -> DataFrame:
    return fixtures.table(c.spark, c.sf_dir, name)


def place(c, name: str) -> str:
    return f"{folder(c.spark)}/{name}-{uuid.uuid4().hex}"


# Sources and sinks.


@query
def scan_all_tables(c):
    counts = [raw(c, t).agg(F.lit(t).alias("name"), F.count("*").alias("n")) for t in TABLES]
    out = counts[0]
    for n in counts[1:]:
        out = out.unionByName(n)
    return out


@query
def scan_pruned(c):
    return raw(c, "lineitem").where("l_shipdate >= TIMESTAMP_NTZ'1996-01-01 00:00:00'").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


def _round_trip(c, table: str, form: str, **options) -> DataFrame:
    df, path = raw(c, table), place(c, form)
    df.write.options(**options).format(form).save(path)
    return c.spark.read.schema(df.schema).options(**options).format(form).load(path)


@query
def scan_csv(c):
    return _round_trip(c, "nation", "csv", header="true")


@query
def scan_json(c):
    return _round_trip(c, "orders", "json").groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query
def scan_orc(c):
    return _round_trip(c, "supplier", "orc")


@query
def scan_text(c):
    path = place(c, "text")
    announcements.announced(c.events, c.removed).select("line_text").write.text(path)
    return announcements.parsed(c.spark.read.text(path).withColumnRenamed("value", "line_text"))


@query
def inline_values(c):
    """A table of inline values names the codes of a given one."""
    kinds = c.spark.sql("SELECT * FROM VALUES ('R', 'returned'), ('A', 'accepted'), ('N', 'neither') AS t(code, kind)")
    return raw(c, "lineitem").join(F.broadcast(kinds), F.expr("l_returnflag = code")).groupBy("kind").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query
def sink_partitioned(c):
    path = place(c, "partitioned")
    raw(c, "part").write.partitionBy("p_brand").parquet(path)
    return c.spark.read.parquet(path).where("p_brand = 'Brand#13'").groupBy("p_brand", "p_type").agg(F.count("*").alias("n"))


@query
def sink_bucketed(c):
    """Two tables bucketed alike join without an exchange; the tables live in the session's warehouse."""
    a, b = f"bucket_a_{uuid.uuid4().hex}", f"bucket_b_{uuid.uuid4().hex}"
    raw(c, "orders").select("o_orderkey", "o_custkey").write.bucketBy(8, "o_custkey").saveAsTable(a)
    raw(c, "customer").select("c_custkey", "c_nationkey").write.bucketBy(8, "c_custkey").saveAsTable(b)
    return c.spark.table(a).join(c.spark.table(b).hint("merge"), F.expr("o_custkey = c_custkey")).groupBy("c_nationkey").agg(F.count("*").alias("n"))


# Filters and projections.


@query
def filter_rlike(c):
    return raw(c, "part").where(F.col("p_name").rlike("^c.*t$")).select("p_partkey", "p_name")


@query
def filter_in(c):
    return raw(c, "orders").where(F.col("o_orderpriority").isin("1-URGENT", "3-MEDIUM")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query
def filter_null_safe(c):
    return c.disrupted_hops.join(c.hops.withColumnRenamed("hops", "h0"), ["o", "d"], "right").where(~F.col("hops").eqNullSafe(F.col("h0"))).groupBy("event_id").agg(F.count("*").alias("n"))


@query
def project_case(c):
    return raw(c, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "owes").when(F.col("c_acctbal") < 5000, "some").otherwise("much").alias("standing"))


@query
def project_try(c):
    return raw(c, "events").select("event_id", F.round(F.try_divide(F.lit(1.0), F.floor("value") % 7), 6).alias("ratio"), F.expr("try_cast(event_type AS INT)").alias("number"))


# Joins.


@query
def join_sort_merge(c):
    j = raw(c, "lineitem").join(raw(c, "orders").hint("merge"), F.expr("l_orderkey = o_orderkey"))
    return j.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query
def join_shuffle_hash(c):
    j = raw(c, "lineitem").join(raw(c, "orders").hint("shuffle_hash"), F.expr("l_orderkey = o_orderkey"))
    return j.groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("users"))


@query
def join_range_lookback(c):
    return c.past.groupBy("event_id").agg(F.count("*").alias("n"), F.min("day").alias("first_day"), F.max("day").alias("last_day"))


@query
def join_interval(c):
    """Rows of a user within 30 minutes after another row of theirs: equi-join on user and half-hour bin, not a range join."""
    e = raw(c, "events").select("user_id", "event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    half = 1_800_000_000
    a = e.select("user_id", F.col("event_id").alias("first_id"), F.col("us").alias("t0"), F.explode(F.array(F.expr(f"us div {half}"), F.expr(f"us div {half} + 1"))).alias("bin"))
    b = e.select("user_id", F.col("event_id").alias("next_id"), F.col("us").alias("t1"), F.expr(f"us div {half}").alias("bin"))
    return a.join(b, ["user_id", "bin"]).where(f"t1 > t0 AND t1 <= t0 + {half}").select("user_id", "first_id", "next_id")


@query
def join_semi(c):
    return raw(c, "customer").join(raw(c, "orders"), F.expr("c_custkey = o_custkey AND o_totalprice > 400000"), "left_semi").select("c_custkey")


@query
def join_anti(c):
    """Affected pairs of event 4 that event 1 leaves alone."""
    pairs = lambda e: c.affected.where(F.col("event_id") == e).select("o", "d")
    return pairs(4).join(pairs(1), ["o", "d"], "left_anti")


@query
def join_full_outer(c):
    normal = c.journeys.where("NOT alternative").groupBy("o", "d").agg(F.count("*").alias("normal"))
    other = c.journeys.where("alternative").groupBy("o", "d").agg(F.count("*").alias("disrupted"))
    return normal.join(other, ["o", "d"], "full")


@query
def join_cross(c):
    return c.main_events.select("event_id").crossJoin(F.broadcast(fixtures.stations(c.spark, c.sf_dir).select("station_id")))


@query
def join_lateral(c):
    """The two stations nearest to each stop, from a lateral join."""
    s = fixtures.stations(c.spark, c.sf_dir)
    dx, dy = F.col("x") - F.col("p.x").outer(), F.col("y") - F.col("p.y").outer()
    near = c.stops.select("stop_id", "x", "y").alias("p").lateralJoin(s.select("station_id", F.round(dx * dx + dy * dy, 6).alias("gap")))
    r = F.row_number().over(Window.partitionBy("stop_id").orderBy("gap", "station_id"))
    return near.withColumn("r", r).where("r <= 2").select("stop_id", "station_id")


@query
def join_left_null(c):
    """Pairs an event leaves without any way."""
    return c.affected.where("d_disrupted IS NULL").groupBy("event_id").agg(F.count("*").alias("n"))


# Aggregates.


@query
def agg_distinct(c):
    return raw(c, "orders").groupBy("o_orderpriority").agg(F.countDistinct("o_custkey").alias("users"))


@query
def agg_approx_distinct(c):
    return raw(c, "orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey", 0.02).alias("users"))


@query
def agg_percentile_approx(c):
    return raw(c, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.5, 10_000).alias("median"))


@query
def agg_grouping_sets(c):
    part = raw(c, "part")
    return part.groupingSets([["p_brand", "p_size"], ["p_brand"], []], "p_brand", "p_size").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))


@query
def agg_rollup(c):
    return raw(c, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))


@query
def agg_pivot(c):
    p = c.removed.groupBy("event_id").pivot("line", list(range(6))).agg(F.count(F.lit(1)))
    return p.select("event_id", *[F.coalesce(F.col(str(k)), F.lit(0)).alias(f"line{k}") for k in range(6)])


@query
def agg_filter_clause(c):
    return raw(c, "lineitem").groupBy("l_linestatus").agg(F.count_if(F.col("l_returnflag") == "R").alias("returned"), F.expr("round(sum(l_quantity) FILTER (WHERE l_discount > 0.05), 2)").alias("cheap"))


@query
def agg_max_by(c):
    return raw(c, "orders").groupBy("o_custkey").agg(F.max(F.struct("o_totalprice", (-F.col("o_orderkey")).alias("k"))).alias("m")).select("o_custkey", (-F.col("m.k")).alias("o_orderkey"))


@query
def agg_mode(c):
    n = raw(c, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    return n.groupBy("user_id").agg(F.min(F.struct((-F.col("n")).alias("n"), "event_type")).alias("m")).select("user_id", F.col("m.event_type").alias("mode"))


@query
def agg_collect_sorted(c):
    """Sizes of each type; the list is bounded by the number of sizes."""
    return raw(c, "part").groupBy("p_type").agg(F.array_join(F.sort_array(F.collect_set("p_size")), ",").alias("sizes"))


@query
def agg_stats(c):
    q, p = "l_quantity", "l_extendedprice"
    names = {"sd": F.stddev_samp(q), "corr": F.corr(q, p), "slope": F.regr_slope(F.col(p), F.col(q)), "cov": F.covar_pop(q, "l_discount")}
    return raw(c, "lineitem").groupBy("l_returnflag").agg(*[F.round(f, 6 if n == "corr" else 3).alias(n) for n, f in names.items()])


@query
def agg_two_level(c):
    return impact.normal_ridership(c.past, c.main_events)


@query
def agg_elementwise(c):
    v = raw(c, "embeddings").select("label", F.posexplode(F.slice("embedding", 1, 8)).alias("place", "x"))
    return v.groupBy("label", "place").agg(*[F.round(f(F.col("x").cast("double")), 5).alias(f.__name__) for f in (F.min, F.max, F.avg)])


@query
def agg_outer_product(c):
    x = raw(c, "embeddings").select(*[F.col("embedding")[i].cast("double").alias(f"x{i}") for i in range(4)])
    return x.agg(*[F.round(F.sum(F.col(f"x{i}") * F.col(f"x{j}")), 4).alias(f"s{i}{j}") for i in range(4) for j in range(i, 4)])


# Windows, order, sets.


@query
def win_rank(c):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return raw(c, "part").select("p_partkey", F.row_number().over(w.orderBy("p_size", "p_partkey")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"))


@query
def win_percent(c):
    w = Window.partitionBy("method").orderBy("ae", "event_id", "round", "o", "d")
    return c.fixture_errors.select("method", "event_id", "round", "o", "d", F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.ntile(4).over(w).alias("q"))


@query
def win_lag_gap(c):
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("us", "event_id")
    return raw(c, "events").withColumn("us", us).select("event_id", (F.col("us") - F.lag("us").over(w)).alias("gap_us"))


@query
def win_running_rows(c):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return raw(c, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("so_far"))


@query
def win_rolling_range(c):
    """Orders of the week that ends on each day, from daily counts."""
    day = raw(c, "orders").groupBy("o_orderpriority", F.datediff("o_orderdate", F.lit("1990-01-01")).alias("day")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("o_orderpriority").orderBy("day").rangeBetween(-6, 0)
    return day.select("o_orderpriority", "day", F.sum("n").over(w).alias("week"))


@query
def win_first_last(c):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return raw(c, "events").select("event_id", F.first("event_type").over(w).alias("f"), F.last("event_type").over(w).alias("l"), F.nth_value("event_type", 2).over(w).alias("second"))


@query
def sort_limit(c):
    return raw(c, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice")


@query
def sort_within(c):
    return raw(c, "nation").repartition(4, "n_regionkey").sortWithinPartitions("n_regionkey", "n_nationkey")


def _pairs(c, event):
    return c.affected.where(F.col("event_id") == event).select("o")


@query
def set_union_all(c):
    return _pairs(c, 1).unionAll(_pairs(c, 2))


@query
def set_intersect_all(c):
    return _pairs(c, 1).intersectAll(_pairs(c, 4))


@query
def set_except_all(c):
    return _pairs(c, 4).exceptAll(_pairs(c, 6))


# Functions.


@query
def fn_string(c):
    p = raw(c, "part")
    return p.select("p_partkey", F.split("p_name", " ")[0].alias("head"), F.regexp_extract("p_brand", "#([0-9]+)", 1).alias("digits"), F.concat_ws("-", "p_type", F.lpad(F.col("p_size").cast("string"), 3, "0")).alias("code"), F.translate("p_name", "aeiou", "AEIOU").alias("loud"), F.levenshtein("p_name", F.lit("cold widget")).alias("edits"))


@query
def fn_date(c):
    d = F.to_date("o_orderdate")
    return raw(c, "orders").select("o_orderkey", F.weekday(d).alias("weekday"), F.to_date(F.date_trunc("month", d)).alias("month"), F.date_add(d, 60).alias("later"), F.datediff(d, F.lit("1995-01-01")).alias("day"))


@query
def fn_math(c):
    return c.stops.select("stop_id", F.round(F.hypot("x", "y"), 4).alias("far"), F.round(F.log1p("x"), 6).alias("ln"), F.greatest("x", "y").alias("most"), F.pmod("stop_id", F.lit(7)).alias("m"), F.round(access_haversine("x", "y"), 3).alias("globe"))


def access_haversine(x, y):
    """Metres between (0, 0) and a point of so many metres east and north, on a globe of 6,371 km."""
    lon, lat = F.col(x) / 6371000.0, F.col(y) / 6371000.0
    h = F.pow(F.sin(lat / 2), 2) + F.cos(lat) * F.pow(F.sin(lon / 2), 2)
    return 2 * 6371000.0 * F.asin(F.sqrt(h))


@query
def fn_array(c):
    e = F.transform(F.slice("embedding", 1, 6), lambda x: F.floor(x * 100))
    v = raw(c, "embeddings").select("vec_id", e.alias("a"))
    join = lambda x: F.array_join(F.transform(x, lambda y: y.cast("string")), ",")
    return v.select("vec_id", join(F.filter("a", lambda x: x > 0)).alias("positive"), F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"), F.exists("a", lambda x: x > 20).alias("large"), join(F.array_sort("a")).alias("ordered"))


@query
def fn_json(c):
    return raw(c, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2"))


@query
def fn_map(c):
    m = F.map_from_entries(F.array(F.struct(F.lit("k"), F.get_json_object("props", "$.k").cast("int")), F.struct(F.lit("v"), F.floor("value").cast("int"))))
    return raw(c, "events").select("event_id", F.array_join(F.array_sort(F.map_keys(F.map_filter(m, lambda _, v: v > 50))), ",").alias("large"))


@query
def fn_decimal(c):
    return raw(c, "orders").groupBy("o_orderstatus").agg(F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("total"))


@query
def fn_vector(c):
    """Five nearest by cosine of all rows to each query vector; queries are the rows whose id divides by 50."""
    v = raw(c, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    v = v.withColumn("n", F.sqrt(dot(F.col("v"), F.col("v"))))
    q = v.where("vec_id % 50 = 0").select(F.col("vec_id").alias("q"), F.col("v").alias("w"), F.col("n").alias("m"))
    near = v.crossJoin(q).where("vec_id <> q").select("q", "vec_id", F.round(dot(F.col("v"), F.col("w")) / (F.col("n") * F.col("m")), 6).alias("cosine"))
    r = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("cosine"), "vec_id"))
    return near.withColumn("r", r).where("r <= 5")


# Sampling and checks.


@query
def sample_congruential(c):
    return raw(c, "orders").where("(o_orderkey * 7919) % 1000 < 50").select("o_orderkey")


@query
def sample_stratified(c):
    return raw(c, "orders").sampleBy("o_orderstatus", {"F": 0.1, "O": 0.2, "P": 1.0}, seed=7).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query
def dq_duplicates(c):
    return raw(c, "lineitem").groupBy("l_orderkey", "l_linenumber").agg(F.count("*").alias("n")).where("n > 1")


@query
def dq_unknown_stop(c):
    return raw(c, "customer").withColumn("s", F.col("c_nationkey") + 4).join(F.broadcast(raw(c, "nation")), F.expr("s = n_nationkey"), "left_anti").select("c_custkey")


@query
def dq_profile(c):
    e = raw(c, "events")
    return e.agg(F.count("*").alias("n"), *[F.count_if(F.col(k).isNull()).alias(f"null_{k}") for k in e.columns], F.min("value").alias("low"), F.max("value").alias("high"))


@query
def gen_posexplode(c):
    return raw(c, "part").select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("place", "word"))


# Methods that need no model.


@query
def stretch_components(c):
    return network.stretch_components(c.removed)


@query
def shortest_paths(c):
    return network.shortest_paths(c.links, c.hops, 8).select("o", "d", F.array_join("path", ">").alias("path"))


@query
def affected_on_path(c):
    return network.affected_on_path(network.shortest_paths(c.links, c.hops, 8), c.affected, c.removed)


@query
def working_days(c):
    return network.working_days(c.events).select("event_id", "day")


@query
def normal_ridership(c):
    return impact.normal_ridership(c.past, c.main_events)


@query
def normal_minutes(c):
    return impact.normal_minutes(c.past, c.affected)


@query
def labels_ridership(c):
    return impact.labels_ridership(c.journeys, c.past, c.affected, c.main_events)


@query
def rider_choices(c):
    return impact.rider_choices(c.journeys, c.regulars, c.affected, c.main_events)


@query
def stability_spread(c):
    from .operators import evaluate

    return evaluate.stability_spread(c.fixture_errors)


@query
def affected_by_limit(c):
    """Affected pairs by the extra hops allowed: never more with a larger limit."""
    base = network.affected_pairs(c.hops, c.disrupted_hops, c.main_events, 0)
    limits = F.broadcast(c.spark.createDataFrame([(k,) for k in (0, 1, 2, 4, 6, 10)], "extra int"))
    return base.crossJoin(limits).where("d_disrupted IS NULL OR d_disrupted - d_normal > extra").groupBy("event_id", "extra").agg(F.count("*").alias("n"))


# Streams: run to the end of the landed files, latest state of each key kept by batch number.


def _landed(c) -> DataFrame:
    events, landing = raw(c, "events"), place(c, "landing")
    events.write.parquet(landing)
    return live.tap_stream(c.spark, landing, events.schema)


@query
def stream_boardings(c):
    return live.upserted(c.spark, live.boardings(_landed(c)), place(c, "stream"), ["start_s", "stop"])


@query
def stream_sliding_batch(c):
    return live.boardings(raw(c, "events").withColumn("t", F.col("ts").cast("timestamp")), span="60 minutes", slide="15 minutes")


@query
def stream_sessions_batch(c):
    return live.sessions(raw(c, "events").withColumn("t", F.col("ts").cast("timestamp")))


@query
def stream_distinct_taps(c):
    return live.appended(c.spark, live.distinct_taps(_landed(c)).select("event_id", "user_id"), place(c, "stream"))
