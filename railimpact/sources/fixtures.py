"""Rail network, disruptions and journeys derived from the given tables by fixed integer rules (FIXTURES.md)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Fixed values: (event, day after 1995-01-01, first half-hour slot, minutes, rule of removed links).
EVENTS = [
    (1, 66, 36, 120, "line = 2"),
    (2, 72, 14, 90, "line = 0 AND least(u, v) >= 5"),
    (3, 73, 14, 120, "u IN (7, 12, 17) OR v IN (7, 12, 17)"),
    (4, 79, 36, 120, "line IN (1, 3)"),
    (5, 85, 15, 60, "u IN (3, 4, 9) OR v IN (3, 4, 9)"),
    (6, 87, 36, 90, "line = 4"),
    (7, 68, 14, 20, "line = 0"),
    (8, 69, 14, 120, "line = 0"),
    (9, 75, 36, 30, "line = 0"),
]
MAIN_EVENTS = 6


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stations(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = F.col("n_nationkey")
    return table(spark, sf_dir, "nation").select(s.cast("long").alias("station_id"), (s % 5).alias("line"), F.expr("1000.0D + 2000 * (n_nationkey div 5)").alias("x"), F.expr("1000.0D + 2000 * (n_nationkey % 5)").alias("y"))


def links(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = stations(spark, sf_dir).select(F.col("station_id").alias("u"), "line")
    along = s.where("u < 20").select("u", (F.col("u") + 5).alias("v"), "line")
    across = s.where("u % 5 < 4 AND (u div 5) % 2 = 0").select("u", (F.col("u") + 1).alias("v"), F.lit(5).alias("line"))
    one = along.unionByName(across)
    return one.unionByName(one.select(F.col("v").alias("u"), F.col("u").alias("v"), "line"))


def events(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(e, d, s, m) for e, d, s, m, _ in EVENTS], "event_id int, day int, slot int, minutes int").withColumn("last_slot", F.expr("slot + minutes div 30 - 1"))


def reports(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Disruption reports from the given events: event_id, day after Sunday 2023-12-31, slot, minutes, last_slot."""
    r = table(spark, sf_dir, "events").selectExpr("event_id", "datediff(ts, DATE'2023-12-31') AS day", "2 * hour(ts) + CAST(minute(ts) div 30 AS INT) AS slot", "CAST(floor(value) AS INT) AS minutes")
    return r.withColumn("last_slot", F.expr("CAST(slot + minutes div 30 - 1 AS INT)"))


def removed_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, u, v, line) of links out of service: one scan, each link exploded to its events."""
    hit = F.array(*[F.when(F.expr(rule), F.lit(e)) for e, *_, rule in EVENTS])
    return links(spark, sf_dir).select(F.explode(F.array_compact(hit)).alias("event_id"), "u", "v", "line")


def base_journeys(spark: SparkSession, sf_dir: str, hops: DataFrame) -> DataFrame:
    """Working-day rail journeys: user_id, day, slot, o, d, minutes.  hops(o, d, hops) is the intact network's."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    j = li.join(o, F.expr("l_orderkey = o_orderkey")).join(c, F.expr("o_custkey = c_custkey")).join(s, F.expr("l_suppkey = s_suppkey"))
    j = j.selectExpr(
        "o_custkey AS user_id",
        "(datediff(o_orderdate, DATE'1995-01-01') + 13 * l_linenumber) % 91 AS day",
        "CAST(c_nationkey AS BIGINT) AS h",
        "CASE WHEN (o_custkey div 6) % 4 <> 3 AND (7 * l_orderkey + 3 * l_linenumber + l_partkey) % 10 < 8 THEN (c_nationkey + 4 + 3 * (o_custkey % 6)) % 25 ELSE s_nationkey END AS z",
        "l_linenumber % 2 = 1 AS out",
        "CAST(l_partkey % 4 AS INT) AS q",
        "(l_quantity - 25) / 25 AS noise",
    ).where("z <> h AND day % 7 NOT IN (0, 6)")
    j = j.selectExpr("user_id", "day", "IF(out, 14, 36) + q AS slot", "IF(out, h, z) AS o", "IF(out, z, h) AS d", "noise")
    return j.join(F.broadcast(hops), ["o", "d"]).selectExpr("user_id", "day", "slot", "o", "d", "4 + 2.5D * hops + noise AS minutes")


def attempts(spark: SparkSession, sf_dir: str, affected: DataFrame, hops: DataFrame) -> DataFrame:
    """Planted behaviour: per main event and habitual user on an affected pair, whether they stay and for how long."""
    c = table(spark, sf_dir, "customer").where("(c_custkey div 6) % 4 <> 3").selectExpr("c_custkey AS user_id", "CAST(c_nationkey AS BIGINT) AS h", "(c_nationkey + 4 + 3 * (c_custkey % 6)) % 25 AS w")
    e = F.broadcast(events(spark).where(F.col("event_id") <= MAIN_EVENTS))
    a = c.crossJoin(e).selectExpr("event_id", "day", "slot", "minutes AS span", "user_id", "IF(slot < 20, h, w) AS o", "IF(slot < 20, w, h) AS d")
    a = a.join(F.broadcast(affected.select("event_id", "o", "d")), ["event_id", "o", "d"]).join(F.broadcast(hops), ["o", "d"])
    two = "CAST(o % 5 <> d % 5 AND o div 5 <> d div 5 AS INT)"
    a = a.withColumn("two", F.expr(two))
    return a.selectExpr("event_id", "user_id", "day", "slot + CAST((user_id % (span div 2)) div 30 AS INT) AS slot", "o", "d", "(31 * user_id + 17 * o + d) % 100 < greatest(5, 65 - 20 * two - 4 * hops) AS stays", "4 + 2.5D * hops + 6 + 3 * hops + 8 * two + user_id % 5 - 2 AS minutes")


def journeys(spark: SparkSession, sf_dir: str, affected: DataFrame, hops: DataFrame) -> DataFrame:
    """Base journeys less those that a main event swallowed, plus the stayers' ones; alternative marks the latter."""
    main = affected.join(F.broadcast(events(spark).where(F.col("event_id") <= MAIN_EVENTS)), "event_id").selectExpr("day AS day0", "slot AS slot0", "last_slot", "o AS o0", "d AS d0")
    base = base_journeys(spark, sf_dir, hops).join(F.broadcast(main), F.expr("day = day0 AND o = o0 AND d = d0 AND slot BETWEEN slot0 AND last_slot"), "left_anti")
    stay = attempts(spark, sf_dir, affected, hops).where("stays").select("user_id", "day", "slot", "o", "d", "minutes")
    return base.withColumn("alternative", F.lit(False)).unionByName(stay.withColumn("alternative", F.lit(True)))


def bus_stops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """service, stop_id, seq, n, x, y from the embedding table."""
    return table(spark, sf_dir, "embeddings").selectExpr("vec_id AS stop_id", "label AS service", "CAST(embedding[1] AS DOUBLE) AS rank_by", "CAST(embedding[3] AS DOUBLE) AS jit").selectExpr(
        "stop_id", "service", "jit",
        "row_number() OVER (PARTITION BY service ORDER BY rank_by, stop_id) - 1 AS seq",
        "count(*) OVER (PARTITION BY service) AS n",
    ).selectExpr(
        "service", "stop_id", "seq", "n",
        "IF(service % 2 = 0, 10000D * seq / n, 1000D * service + 400 * jit) AS x",
        "IF(service % 2 = 0, 1000D * (service + 1) + 400 * jit, 10000D * seq / n) AS y",
    )


def headways(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(service, wait_low, wait_high): shortest and longest wait of every bus service."""
    k = table(spark, sf_dir, "embeddings").selectExpr("label").distinct()
    return k.selectExpr("concat('B', label) AS service", "2.0D + label % 3 AS wait_low", "8.0D + label AS wait_high")


def leg_taps(spark: SparkSession, sf_dir: str, affected: DataFrame, hops: DataFrame) -> DataFrame:
    """Taps of the stayers' legs by the planted choice: user_id, day, service, board, alight, board_min, alight_min.

    A rail leg along a row that the event cut between its ends becomes the parallel bus.
    """
    x = attempts(spark, sf_dir, affected, hops).where("stays").withColumn("choice", F.expr("(user_id div 24) % 4"))
    x = x.selectExpr("*", "o % 5 AS ro", "d % 5 AS rd", "o div 5 AS co", "d div 5 AS cd")
    # One leg on a shared row or column; else along the row first (even choices) or the column first.
    x = x.withColumn("corner", F.expr("IF(choice % 2 = 0, 5 * cd + ro, 5 * co + rd)"))
    along = "named_struct('board', o, 'alight', d, 'lane', {lane}, 'rail', false)"
    two = "array(named_struct('board', o, 'alight', corner, 'lane', {a}, 'rail', {ra}), named_struct('board', corner, 'alight', d, 'lane', {b}, 'rail', {rb}))"
    legs = f"""CASE WHEN ro = rd THEN array({along.format(lane="2 * ro")}) WHEN co = cd THEN array({along.format(lane="2 * co + 1")})
      WHEN choice % 2 = 0 THEN {two.format(a="2 * ro", ra="choice = 2", b="2 * cd + 1", rb="false")}
      ELSE {two.format(a="2 * co + 1", ra="false", b="2 * rd", rb="choice = 3")} END"""
    x = x.withColumn("legs", F.expr(legs)).select("event_id", "user_id", "day", "slot", "minutes", F.size("legs").alias("n"), F.posexplode("legs").alias("k", "leg"))
    cut = removed_links(spark, sf_dir).selectExpr("event_id", "u % 5 AS row", "least(u, v) div 5 AS col", "line").where("line = row")
    cut = cut.groupBy("event_id", "row").agg(F.collect_set("col").alias("cols"))
    x = x.join(cut, (x.event_id == cut.event_id) & (F.expr("leg.board % 5") == cut.row), "left").drop(cut.event_id)
    broken = "exists(coalesce(cols, array()), c -> c >= least(leg.board div 5, leg.alight div 5) AND c < greatest(leg.board div 5, leg.alight div 5))"
    service = f"IF(leg.rail AND NOT {broken}, concat('R', leg.board, '-', leg.alight), concat('B', leg.lane))"
    start = "slot * 30.0D + k * minutes / n"
    return x.selectExpr("user_id", "day", f"{service} AS service", "leg.board AS board", "leg.alight AS alight", f"{start} AS board_min", "slot * 30.0D + (k + 1) * minutes / n - IF(k + 1 < n, 3, 0) AS alight_min")
