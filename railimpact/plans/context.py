"""The tables every query starts from, built lazily and once per query."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import access, impact, journeys, legs, methods, network, plane, regulars, routes
from ..sources import fixtures
from .tables import staged


class Context:
    """Fixture tables of one directory.  extra_hops is 1 on the fixture network, whose diameter is 8."""

    def __init__(self, spark: SparkSession, sf_dir: str, extra_hops: int = 1):
        self.spark, self.sf_dir, self.extra_hops = spark, sf_dir, extra_hops

    @cached_property
    def links(self) -> DataFrame:
        return fixtures.links(self.spark, self.sf_dir)

    @cached_property
    def events(self) -> DataFrame:
        return fixtures.events(self.spark)

    @cached_property
    def reports(self) -> DataFrame:
        return fixtures.reports(self.spark, self.sf_dir)

    @cached_property
    def main_events(self) -> DataFrame:
        return self.events.where(F.col("event_id") <= fixtures.MAIN_EVENTS)

    @cached_property
    def hops(self) -> DataFrame:
        return network.hop_distances(self.links.select(F.lit(0).alias("event_id"), "u", "v")).select("o", "d", "hops")

    @cached_property
    def disrupted_hops(self) -> DataFrame:
        return network.hop_distances(network.surviving_links(self.links, self.main_events, fixtures.removed_links(self.spark, self.sf_dir)))

    def affected_at(self, extra_hops: int) -> DataFrame:
        return network.affected_pairs(self.hops, self.disrupted_hops, self.main_events, extra_hops)

    @cached_property
    def affected(self) -> DataFrame:
        return self.affected_at(self.extra_hops)

    @cached_property
    def journeys(self) -> DataFrame:
        return fixtures.journeys(self.spark, self.sf_dir, self.affected, self.hops)

    @cached_property
    def past(self) -> DataFrame:
        return regulars.lookback(self.journeys, self.main_events)

    @cached_property
    def counts(self) -> DataFrame:
        return regulars.od_counts(self.past)

    @cached_property
    def regulars(self) -> DataFrame:
        return regulars.trim_entropy(regulars.frequent(regulars.dominant(self.counts)))

    @cached_property
    def labels(self) -> DataFrame:
        return impact.labels(self.journeys, self.past, self.regulars, self.affected, self.main_events)

    @cached_property
    def removed(self) -> DataFrame:
        return fixtures.removed_links(self.spark, self.sf_dir)

    @cached_property
    def stops(self) -> DataFrame:
        return fixtures.bus_stops(self.spark, self.sf_dir)

    @cached_property
    def near(self) -> DataFrame:
        return routes.near_services(self.stops, fixtures.stations(self.spark, self.sf_dir))

    @cached_property
    def candidates(self) -> DataFrame:
        return self.candidates_at()

    def candidates_at(self, max_detour: float = 1.5, metres: float = 500.0) -> DataFrame:
        stations = fixtures.stations(self.spark, self.sf_dir)
        near = routes.near_services(self.stops, stations, metres)
        change = routes.transfers(access.walk_edges(self.stops, metres), self.stops)
        return routes.candidates(self.affected, near, change, self.disrupted_hops, routes.link_metres(self.links, stations), max_detour)

    @cached_property
    def linked(self) -> DataFrame:
        """Journeys linked from the stayers' taps."""
        return journeys.link(fixtures.leg_taps(self.spark, self.sf_dir, self.affected, self.hops))

    @cached_property
    def observed(self) -> DataFrame:
        return routes.observed(self.linked, self.main_events, self.affected)

    @cached_property
    def labelled_routes(self) -> DataFrame:
        return routes.labelled(self.candidates, self.observed)

    @cached_property
    def profiled(self) -> DataFrame:
        return routes.max_cosine(routes.profile(self.labelled_routes, fixtures.headways(self.spark, self.sf_dir), self.affected))

    def with_vectors(self, rows: DataFrame) -> DataFrame:
        each = legs.legs(rows, fixtures.headways(self.spark, self.sf_dir), legs.station_riders(self.past), self.near)
        return legs.route_vectors(rows, each, self.affected)

    @cached_property
    def event_points(self) -> DataFrame:
        touched = network.affected_on_path(network.shortest_paths(self.links, self.hops, 8), self.affected, self.removed)
        return methods.event_features(self.main_events, self.affected, self.removed, self.hops, touched)

    @cached_property
    def planes(self) -> DataFrame:
        """Both domains' points on their planes; the route domain over the travelled routes of each pair."""
        self.staged_network()
        self.labelled_routes = staged(self.labelled_routes, "labelled")
        routed = legs.od_points(self.with_vectors(self.labelled_routes).where("label = 1"))
        both = [("event", self.event_points.join(routed.select("event_id", "o", "d"), ["event_id", "o", "d"], "left_semi")), ("route", routed)]
        named = [plane.plane(staged(p, "points")).select(F.lit(k).alias("domain"), "*") for k, p in both]
        return named[0].unionByName(named[1])

    def staged_network(self) -> None:
        """The network tables are bounded by stations and feed every branch of the methods: computed once."""
        self.hops, self.affected = staged(self.hops, "hops"), staged(self.affected, "affected")

    @cached_property
    def method_tables(self) -> tuple[DataFrame, DataFrame]:
        """Points of all affected pairs, with labels where there are any, and routes."""
        self.staged_network()
        self.past = staged(self.past, "past")
        self.labelled_routes = staged(self.labelled_routes, "labelled")
        self.profiled = staged(self.profiled, "profiled")
        points = self.event_points.join(self.labels, ["event_id", "o", "d"], "left").select("event_id", "o", "d", "stay_ratio", "delay", "f")
        return staged(points, "points"), staged(self.with_vectors(self.profiled), "routes")

    def errors(self, rounds: int) -> DataFrame:
        points, found = self.method_tables
        return methods.leave_one_out(points.where("stay_ratio IS NOT NULL"), found, fixtures.MAIN_EVENTS, rounds)

    @cached_property
    def fixture_errors(self) -> DataFrame:
        """Errors by rule for two methods and ten rounds, to check measures without a model."""
        m = self.spark.range(1, 3).selectExpr("CAST(id AS INT) AS k").crossJoin(self.spark.range(1, 11).selectExpr("CAST(id AS INT) AS round"))
        return self.affected.select("event_id", "o", "d").crossJoin(F.broadcast(m)).selectExpr("concat('m', k) AS method", "event_id", "round", "o", "d", "((o * 13 + d * 7 + round * 5 + event_id * 11 + k * 3) % 97) / 97.0D AS ae")
