"""Plane, overlap, leg vectors, route quality and onset prediction against small references."""

import numpy as np

from railimpact.operators import legs, methods, plane

POINT = "event_id int, o long, d long, f array<double>"
ROUTE = "event_id int, o long, d long, signature string, n_legs int, label int, similarity double, v array<double>, walk_m double, " + ", ".join(f"{c} double" for c in methods.ROUTE if c != "walk_m")


def cloud(seed, shift):
    r = np.random.default_rng(seed)
    x = r.normal(size=(60, 5)) @ r.normal(size=(5, 5))
    event = np.arange(60) % 3 + 1
    x[:, 0] += shift * event
    x[:, 4] = 2.0
    return x, event


def on_plane(spark, x, event):
    rows = [(int(e), i, i + 1, [float(v) for v in f]) for i, (e, f) in enumerate(zip(event, x))]
    return plane.plane(spark.createDataFrame(rows, POINT).repartition(4))


def test_plane_against_numpy(spark):
    x, event = cloud(3, 0.0)
    got = sorted(on_plane(spark, x, event).collect(), key=lambda r: r.o)
    sd = x.std(0)
    z = (x - x.mean(0)) / np.where(sd > 1e-9, sd, 1)
    _, _, main = np.linalg.svd(z, full_matrices=False)
    want = z @ main[:2].T
    want *= np.sign([main[i][np.abs(main[i]).argmax()] for i in range(2)])
    assert np.allclose([(r.pc1, r.pc2) for r in got], want, atol=1e-7)
    assert on_plane(spark, x[:0], event[:0]).count() == 0


def test_overlap_against_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(plane, "BLOCK", 7)
    for shift in (0.0, 200.0):
        x, event = cloud(5, shift)
        d = ((x[:, None, :2] - x[None, :, :2]) ** 2).sum(2) + np.diag(np.full(60, np.inf))
        want = event[d.argmin(1)] != event
        assert (plane.foreign_share(x[:, :2], event) == want).all()
    assert want.mean() == 0
    x, event = cloud(5, 0.0)
    one = on_plane(spark, x, event).selectExpr("'a' AS domain", "*")
    (row,) = plane.overlap(one).collect()
    xy = np.array([(r.pc1, r.pc2) for r in one.orderBy("event_id", "o", "d").collect()])
    assert row.points == 60 and row.overlap == round(float(plane.foreign_share(xy, np.sort(event)).mean()), 6)


def test_leg_vectors(spark):
    rows = spark.createDataFrame([(1, 0, 7, "R0-5>B3", 2, [0.0, 40.0], [1.0, 2.0]), (1, 0, 7, "B2>B3", 2, None, None)], "event_id int, o long, d long, signature string, n_legs int, leg_walks array<double>, leg_stops array<double>")
    waits = spark.createDataFrame([("B2", 4.0, 10.0), ("B3", 2.0, 11.0)], "service string, wait_low double, wait_high double")
    past = spark.createDataFrame([(1, 0, 7)] * 3 + [(1, 5, 0)] * 6, "event_id int, o long, d long")
    near = spark.createDataFrame([(0, 2), (0, 9), (5, 3)], "station_id long, service int")
    pairs = spark.createDataFrame([(1, 0, 7, 4)], "event_id int, o long, d long, d_normal int")
    riders = legs.station_riders(past, 3)
    assert {tuple(r) for r in riders.collect()} == {(1, 0, 1.0, 2.0), (1, 7, 0.0, 1.0), (1, 5, 2.0, 0.0)}
    out = legs.route_vectors(rows, legs.legs(rows, waits, riders, near), pairs)
    got = {r.signature: r.v for r in out.collect()}
    assert got["R0-5>B3"] == [2, 6, 0, 1, 1, 1, 0, 2, 2, 11, 40, 0, 2, 2, 1, 0, 2, 1, 4]
    assert got["B2>B3"] == [4, 10, 0, 0, 0, 1, 0, 1, 2, 11, 0, 0, 0, 0, 1, 0, 2, 1, 4]
    f = legs.od_points(out).collect()[0].f
    assert len(f) == 90 and f[:33] == [0] * 33 and f[33:36] == [2, 3, 4]
    assert legs.od_points(out.limit(0)).count() == 0


def table(seed=1):
    r = np.random.default_rng(seed)
    rows = []
    for e in (1, 2, 3):
        for o in range(12):
            for k in range(6):
                good = k == 0
                totals = [float(v) for v in r.normal(-2 if good else 2, 0.3, len(methods.ROUTE) - 1)]
                rows.append((e, o, o + 1, f"B{k}", 1, int(good), 0.9 if good else 0.1, [float(o)] * legs.width(1), 10.0, *totals))
    return rows


def test_quality_of_separable_routes(spark):
    found = spark.createDataFrame(table(), ROUTE)
    got = methods.route_quality(methods.selected(found, 3), found).where("picker = 'ensemble'").collect()
    assert [(r.chosen, r.real, r.hit, r.precision, r.recall, r.f1) for r in got] == [(12, 12, 12, 1.0, 1.0, 1.0)] * 3


def test_onset_reads_no_label_of_its_event(spark):
    found = spark.createDataFrame(table(), ROUTE)
    points = lambda own: spark.createDataFrame([(e, o, o + 1, own if e == 1 else o / 12, own if e == 1 else 2.0 * o, [0.0]) for e in (1, 2, 3) for o in range(12)], "event_id int, o long, d long, stay_ratio double, delay double, f array<double>")
    run = lambda own: sorted(tuple(r) for r in methods.at_onset(points(own), found, 1).collect())
    one = run(None)
    assert one == run(0.5) and len(one) == 12
    assert max(abs(r[3] - r[1] / 12) for r in one) < 0.15 and max(abs(r[4] - 2 * r[1]) for r in one) < 3
