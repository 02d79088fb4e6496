"""Learners against conditions and closed forms; the stream against its batch form; methods end to end."""

import numpy as np

from railimpact.functions.learn import SVR, BaggedTrees, Linear, Sphere, eliminate, folds, rbf
from railimpact.queries import QUERIES

SF01 = "/root/testdata/sf0.01"


def test_svr_meets_its_optimality_conditions():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(80, 2))
    y = np.sin(2 * x[:, 0]) + 0.1 * rng.normal(size=80)
    m = SVR(c=2.0, eps=0.1, gamma=0.5, sweeps=3000).fit(x, y)
    r = m.predict(x) - y
    free = (np.abs(m.beta) > 1e-6) & (np.abs(m.beta) < 2 - 1e-6)
    assert np.abs(m.beta).max() <= 2
    assert np.abs(np.abs(r[free]) - 0.1).max() < 0.02
    assert (np.abs(r[np.abs(m.beta) <= 1e-6]) <= 0.12).all() and np.abs(r).mean() < 0.2


def test_linear_equals_least_squares():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(50, 3))
    y = x @ [1, -2, 0.5] + 3
    assert np.allclose(Linear().fit(x, y).predict(x), y, atol=1e-4)


def test_sphere_holds_its_class():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(120, 2))
    s = Sphere(nu=0.1, gamma=0.3).fit(x)
    assert abs(s.alpha.sum() - 1) < 1e-9 and (s.alpha >= -1e-12).all()
    assert 0.8 <= s.inside(x).mean() <= 1.0 and not s.inside(np.array([[9.0, 9.0]]))[0]
    assert np.allclose(np.diag(rbf(x, x, 0.3)), 1)


def test_bagged_vote_and_elimination():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 4))
    y = ((x[:, 0] > 0.7) & (x[:, 1] > 0)).astype(int)
    assert ((BaggedTrees(seed=1).fit(x, y).votes(x) > 0.5) == y).mean() > 0.9
    t = 3 * x[:, 2] + 0.01 * rng.normal(size=400)
    assert 2 in eliminate(x, t, folds(400, 5, rng))


def test_stream_equals_batch(spark, tmp_path):
    import shutil

    from railimpact.streaming import live

    src = f"{SF01}/events.parquet"
    (tmp_path / "in").mkdir()
    shutil.copy(src, tmp_path / "in" / "events.parquet")
    taps = live.tap_stream(spark, str(tmp_path / "in"), spark.read.parquet(src).schema)
    q = live.boardings(taps).writeStream.outputMode("complete").format("memory").queryName("live").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = sorted(map(tuple, spark.sql("SELECT start_s, stop, n FROM live").collect()))
    assert got == sorted(map(tuple, QUERIES["stream_boardings_batch"](spark, SF01).select("start_s", "stop", "n").collect()))


def test_one_round_of_all_methods():
    import pandas as pd

    from railimpact.operators import methods

    rng = np.random.default_rng(5)
    keys = [(e, o, d) for e in (1, 2, 3) for o in range(3) for d in range(4)]
    points = pd.DataFrame(keys, columns=["event_id", "o", "d"]).assign(stay_ratio=rng.random(len(keys)), delay=rng.random(len(keys)) * 9, f=[rng.normal(size=3) for _ in keys])
    routes = pd.DataFrame([(*k, 1 + i % 2, int(i % 3 == 0), rng.random(), *rng.random(len(methods.ROUTE))) for k in keys for i in range(6)], columns=["event_id", "o", "d", "n_legs", "label", "similarity", *methods.ROUTE])
    routes["v"] = [list(rng.random(methods.width(n))) for n in routes["n_legs"]]
    out = methods._round(points, routes, 2, 1)
    assert set(out["method"]) == {*methods.METHODS, "constant"} and set(out["event_id"]) == {2} and len(out) == 2 * 6 * 12
    assert (out["ae"] >= 0).all() and out["ae"].notna().all()


def test_errors_without_each_column_against_refits():
    import numpy as np

    from railimpact.functions import learn

    r = np.random.default_rng(2)
    x, fold = r.normal(size=(60, 7)), np.arange(60) % 5
    y = x @ r.normal(size=7) + r.normal(size=60)
    want = [learn.cv_mae(learn.Linear, np.delete(x, j, 1), y, fold) for j in range(7)]
    assert np.allclose(learn._without_each(x, y, fold), want, atol=1e-7)
