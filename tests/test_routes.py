"""Observed routes stay in the labelled table whether they were generated or not; taps become journeys."""

import pytest

from railimpact.operators import journeys, routes

CAND = "event_id int, o long, d long, signature string, n_legs int, walk_m double, rail_stops double, bus_stops double, detour double"


def test_every_real_route_keeps_its_label(spark):
    cands = spark.createDataFrame([(1, 3, 9, "B6", 1, 120.0, 0.0, 4.0, 1.0), (1, 3, 9, "B6>B3", 2, 90.0, 0.0, 5.0, 1.1)], CAND)
    real = spark.createDataFrame([(1, 7, 3, 9, "B6"), (1, 8, 3, 9, "R3-8>B3"), (1, 9, 3, 9, "R3-8>B3")], "event_id int, user_id long, o long, d long, signature string")
    rows = routes.labelled(cands, real)
    assert {(r.signature, r.n_legs, r.label) for r in rows.collect()} == {("B6", 1, 1), ("B6>B3", 2, 0), ("R3-8>B3", 2, 1)}
    assert [tuple(r) for r in routes.imbalance(rows).collect()] == [(1, 2, 2, 1, 1, 2.0)]
    waits = spark.createDataFrame([("B6", 2.0, 14.0), ("B3", 2.0, 11.0)], "service string, wait_low double, wait_high double")
    pairs = spark.createDataFrame([(1, 3, 9, 2)], "event_id int, o long, d long, d_normal int")
    got = {r.signature: r for r in routes.max_cosine(routes.profile(rows, waits, pairs)).collect()}
    assert {k: (r.wait_low, r.wait, r.span) for k, r in got.items()} == {"B6": (2.0, 14.0, 2.0), "B6>B3": (4.0, 25.0, 2.0), "R3-8>B3": (4.0, 17.0, 2.0)}
    assert abs(got["R3-8>B3"].similarity - 1) < 1e-9


def test_taps_link_to_journeys(spark):
    taps = [(1, 5, "B2", 0, 10, 600.0, 612.0), (1, 5, "R10-12", 10, 12, 620.0, 640.0), (1, 5, "B4", 12, 0, 700.0, 720.0), (1, 6, "B2", 0, 10, 600.0, 612.0), (2, 5, "B9", 3, 4, 605.0, 630.0)]
    frame = spark.createDataFrame(taps, "user_id long, day int, service string, board long, alight long, board_min double, alight_min double")
    got = sorted(tuple(r) for r in journeys.link(frame).select("user_id", "day", "o", "d", "minutes", "signature", "pattern", "n_legs").collect())
    assert got == [(1, 5, 0, 12, 40.0, "B2>R10-12", "B>R", 2), (1, 5, 12, 0, 20.0, "B4", "B", 1), (1, 6, 0, 10, 12.0, "B2", "B", 1), (2, 5, 3, 4, 25.0, "B9", "B", 1)]
    assert journeys.link(frame, 59.0).where("n_legs = 2").count() == 1
    assert journeys.link(frame, 60.0).where("n_legs = 3").count() == 1


def paths(taps_near, change, rail, affected, legs):
    """Depth-first over a toy network: what the level-wise joins have to give."""
    out = set()
    for e, o, d in affected:
        for s1 in taps_near[o]:
            if s1 in taps_near[d]:
                out.add((e, o, d, f"B{s1}"))
            out |= {(e, o, d, f"B{s1}>B{s2}") for s2 in taps_near[d] if (s1, s2) in change}
        for ev, u, v in rail:
            if ev == e and u == o and v != d:
                out |= {(e, o, d, f"R{o}-{v}>B{s}") for s in taps_near[v] if s in taps_near[d]}
            if ev == e and v == d and u != o:
                out |= {(e, o, d, f"B{s}>R{u}-{d}") for s in taps_near[o] if s in taps_near[u]}
    return out


@pytest.mark.parametrize("limit,all_pass", [(1e9, True), (0.9, False)])
def test_candidates_against_a_search(spark, limit, all_pass):
    near = {0: [1, 2], 5: [1, 4], 6: [3, 4], 7: [2, 3]}
    at = {0: (0.0, 0.0), 5: (1000.0, 0.0), 6: (1000.0, 1000.0), 7: (0.0, 1000.0)}
    rows = [(s, k, 10.0 * k, i, *at[s]) for s, ks in near.items() for i, k in enumerate(ks)]
    frame = spark.createDataFrame(rows, "station_id long, service int, access double, seq int, x double, y double")
    changes = {(1, 3), (2, 3), (1, 4)}
    change = spark.createDataFrame([(a, b, 5.0, 0, 0.0, 0.0, 1, 0.0, 0.0) for a, b in changes], "a int, b int, walk double, sa int, ax double, ay double, sb int, bx double, by double")
    rail = [(1, 0, 5, 1), (1, 5, 6, 1), (1, 7, 6, 1), (2, 0, 7, 1)]
    affected = [(1, 0, 6, 2), (2, 0, 6, 2), (1, 0, 7, 1)]
    got = routes.candidates(
        spark.createDataFrame(affected, "event_id int, o long, d long, d_normal int"), frame, change,
        spark.createDataFrame(rail, "event_id int, o long, d long, hops int"), spark.createDataFrame([(1000.0,)], "link_m double"), limit,
    ).collect()
    want = paths(near, changes, [r[:3] for r in rail], [a[:3] for a in affected], 2)
    found = {(r.event_id, r.o, r.d, r.signature) for r in got}
    assert found == want if all_pass else found < want
    assert all(r.detour < limit for r in got) and len(found) == len(got)
