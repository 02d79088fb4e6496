"""The five methods under leave-one-event-out, as many small grouped tasks: one per held-out event and round."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.learn import BaggedTrees, Linear, Scaler, Sphere, eliminate, folds, tuned_svr
from .legs import LENGTHS, width

METHODS = ("event_svr", "route_linear", "route_svr", "route_truth", "route_svdd")
ROUTE = ("transfers", "wait_low", "wait", "walk_m", "bus_stops", "rail_stops", "span")


def event_features(events: DataFrame, affected: DataFrame, removed: DataFrame, hops: DataFrame, on_path: DataFrame) -> DataFrame:
    """(event_id, o, d, f) in the event domain: time, size, lines, places, closeness to the broken stretch, and the
    stations of the usual route that lie on it (on_path, its column touched by event and pair)."""
    size = removed.groupBy("event_id").agg(F.count("*").alias("removed_links"), *[F.max((F.col("line") == k).cast("int")).alias(f"line{k}") for k in range(5)])
    touched = removed.select("event_id", F.col("u").alias("t")).union(removed.select("event_id", F.col("v").alias("t"))).distinct()
    all_hops = hops.unionByName(hops.select("o").distinct().selectExpr("o", "o AS d", "0 AS hops"))
    reach = touched.join(all_hops, F.expr("t = d")).groupBy("event_id", F.col("o").alias("s")).agg(F.min("hops").alias("gap"))
    n = affected.withColumn("n_pairs", F.count("*").over(Window.partitionBy("event_id")))
    j = n.join(F.broadcast(size), "event_id").join(F.broadcast(events.select("event_id", "slot")), "event_id")
    j = j.join(F.broadcast(reach.withColumnsRenamed({"s": "o", "gap": "gap_o"})), ["event_id", "o"], "left").join(F.broadcast(reach.withColumnsRenamed({"s": "d", "gap": "gap_d"})), ["event_id", "d"], "left")
    j = j.join(on_path, ["event_id", "o", "d"], "left")
    columns = ["slot", "removed_links", "n_pairs", *(f"line{k}" for k in range(5)), "o div 5", "o % 5", "d div 5", "d % 5", "d_normal", "gap_o", "gap_d", "touched"]
    return j.select("event_id", "o", "d", F.array(*[F.expr(f"CAST(coalesce({c}, 0) AS DOUBLE)") for c in columns]).alias("f"))


def _points(r: pd.DataFrame, keys: pd.DataFrame) -> np.ndarray:
    """legs.od_points over a choice of routes, inside a task."""
    start = np.cumsum([0, *(3 * width(n) for n in LENGTHS)])
    out = np.zeros((len(keys), start[-1]))
    place = {k: i for i, k in enumerate(zip(keys["event_id"], keys["o"], keys["d"]))}
    for (e, o, d, n), g in r.groupby(["event_id", "o", "d", "n_legs"]):
        if (i := place.get((e, o, d))) is not None and n in LENGTHS:
            x, at = np.stack(g["v"].to_numpy()), LENGTHS.index(n)
            out[i, start[at] : start[at + 1]] = np.stack([x.min(0), x.mean(0), x.max(0)], axis=1).ravel()
    return out


def _chosen(r: pd.DataFrame, score: np.ndarray, yes: np.ndarray) -> pd.DataFrame:
    """Routes said to be real; a pair without one keeps its best-scored route."""
    r = r.assign(score=score, yes=yes)
    pair = ["event_id", "o", "d"]
    none = ~r.groupby(pair)["yes"].transform("any")
    best = r.index.isin(r.groupby(pair)["score"].idxmax())
    return r[r["yes"] | (none & best)]


def _picks(routes: pd.DataFrame, held: int, rnd: int, rng: np.random.Generator) -> dict[str, pd.DataFrame]:
    """Routes said to be real by models that saw no label of the held event."""
    x, y = routes[list(ROUTE)].to_numpy(float), routes["label"].to_numpy()
    train = (routes["event_id"] != held).to_numpy()
    pos, neg = np.flatnonzero(train & (y == 1)), np.flatnonzero(train & (y == 0))
    weight = routes["similarity"].to_numpy()[neg] + 1e-6
    drawn = rng.choice(neg, min(len(neg), 3 * max(1, len(pos))), replace=False, p=weight / weight.sum()) if len(neg) else neg
    take, scale = np.r_[pos, drawn], Scaler(x[train])
    vote = BaggedTrees(seed=rnd).fit(scale(x[take]), y[take]).votes(scale(x))
    far = -Sphere().fit(scale(x[pos])).distance(scale(x)) if len(pos) else np.zeros(len(x))
    edge = np.quantile(far[pos], 0.1) if len(pos) else 0.0
    return {"ensemble": _chosen(routes, vote, vote > 0.5), "sphere": _chosen(routes, far, far >= edge), "truth": routes[y == 1]}


def _round(points: pd.DataFrame, routes: pd.DataFrame, held: int, rnd: int) -> pd.DataFrame:
    rng = np.random.default_rng([held, rnd])
    picks = _picks(routes, held, rnd, rng)
    test = (points["event_id"] == held).to_numpy()
    domain = {k: _points(r, points) for k, r in picks.items()} | {"event": np.stack(points["f"].to_numpy())}
    rows = []
    for metric in ("stay_ratio", "delay"):
        target = points[metric].to_numpy(float)
        known = ~np.isnan(target)
        a, b = known & ~test, known & test
        if a.sum() < 10 or not b.any():
            continue
        fold = folds(int(a.sum()), 5, rng)
        kept = {}
        for method, space, linear in (("event_svr", "event", False), ("route_linear", "ensemble", True), ("route_svr", "ensemble", False), ("route_truth", "truth", False), ("route_svdd", "sphere", False)):
            f, ya = domain[space], target[a]
            s = Scaler(f[a])
            if space not in kept:
                kept[space] = eliminate(s(f[a]), ya, fold)
            k = kept[space]
            model = Linear().fit(s(f[a])[:, k], ya) if linear else tuned_svr(s(f[a])[:, k], ya, fold)
            ae = np.abs(model.predict(s(f[b])[:, k]) - target[b])
            rows.append(pd.DataFrame({"method": method, "metric": metric, "event_id": held, "round": rnd, "o": points["o"][b], "d": points["d"][b], "ae": ae, "chosen": len(picks[space]) / max(1, len(routes)) if space in picks else np.nan}))
        floor = np.abs(np.mean(target[a]) - target[b])
        rows.append(pd.DataFrame({"method": "constant", "metric": metric, "event_id": held, "round": rnd, "o": points["o"][b], "d": points["d"][b], "ae": floor, "chosen": np.nan}))
    return pd.concat(rows) if rows else pd.DataFrame(columns=["method", "metric", "event_id", "round", "o", "d", "ae", "chosen"])


ERRORS = "method string, metric string, event_id int, round int, o long, d long, ae double, chosen double"


ROUTE_ROW = ("event_id", "o", "d", "signature", "n_legs", "label", "similarity", "v")
ORDER = ["event_id", "o", "d"]


def selected(routes: DataFrame, events: int, rnd: int = 1) -> DataFrame:
    """(held, picker, o, d, signature, label): the held events' routes that ensemble and sphere choose, one task an event."""
    held = F.broadcast(routes.sparkSession.range(1, events + 1).selectExpr("CAST(id AS INT) AS held"))

    def run(key: tuple, r: pd.DataFrame) -> pd.DataFrame:
        e = int(key[0])
        picks = _picks(r.sort_values([*ORDER, "signature"], ignore_index=True), e, rnd, np.random.default_rng([e, rnd]))
        rows = [p[p["event_id"] == e].assign(held=e, picker=k) for k, p in picks.items() if k != "truth"]
        return pd.concat(rows)[["held", "picker", "o", "d", "signature", "label"]]

    rows = routes.select(*ROUTE_ROW, *ROUTE).crossJoin(held).groupBy("held")
    return rows.applyInPandas(run, "held int, picker string, o long, d long, signature string, label int")


def route_quality(chosen: DataFrame, routes: DataFrame) -> DataFrame:
    """Precision, recall and F1 of the chosen routes against the travelled ones, by event and picker."""
    real = routes.where("label = 1").groupBy(F.col("event_id").alias("held")).agg(F.count("*").alias("real"))
    g = chosen.groupBy("held", "picker").agg(F.count("*").alias("chosen"), F.sum("label").alias("hit")).join(real, "held")
    share = lambda a, b: F.round(F.try_divide(a, b), 6)
    return g.select("held", "picker", "chosen", "real", "hit", share(F.col("hit"), F.col("chosen")).alias("precision"), share(F.col("hit"), F.col("real")).alias("recall"), share(2 * F.col("hit"), F.col("chosen") + F.col("real")).alias("f1"))


def at_onset(points: DataFrame, routes: DataFrame, event: int) -> DataFrame:
    """(event_id, o, d, stay_ratio, delay) predicted for every affected pair of an event just announced.

    Models learn from the other events; the event's own labels, should there be any, are not read.  Nothing of the
    event but what is out of service and when it began is used, so its duration may be unknown.
    """
    own = F.col("event_id") == event
    p = points.withColumns({c: F.when(~own, F.col(c)) for c in ("stay_ratio", "delay")}).withColumn("t", F.lit(0)).groupBy("t")
    r = routes.select(*ROUTE_ROW, *ROUTE).withColumn("label", F.when(own, 0).otherwise(F.col("label")))
    r = r.where(~own | F.col("walk_m").isNotNull()).withColumn("t", F.lit(0)).groupBy("t")

    def run(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        a, b = a.sort_values(ORDER, ignore_index=True), b.sort_values([*ORDER, "signature"], ignore_index=True)
        rng = np.random.default_rng([event, 0])
        x, new = _points(_picks(b, event, 0, rng)["ensemble"], a), (a["event_id"] == event).to_numpy()
        out = a.loc[new, ORDER].reset_index(drop=True)
        for metric in ("stay_ratio", "delay"):
            y = a[metric].to_numpy(float)
            seen = ~np.isnan(y)
            s, fold = Scaler(x[seen]), folds(int(seen.sum()), 5, rng)
            k = eliminate(s(x[seen]), y[seen], fold)
            out[metric] = tuned_svr(s(x[seen])[:, k], y[seen], fold).predict(s(x[new])[:, k])
        out["stay_ratio"] = out["stay_ratio"].clip(0, 1)
        return out

    return p.cogroup(r).applyInPandas(run, "event_id int, o long, d long, stay_ratio double, delay double")


def leave_one_out(points: DataFrame, routes: DataFrame, events: int, rounds: int) -> DataFrame:
    """Error rows of all methods.  Points and routes are bounded by stations squared times events, whatever the taps;
    each task gets them as one cogroup and redraws negatives, bags and folds from (event, round)."""
    spark = points.sparkSession
    tasks = lambda: F.broadcast(spark.range(events * rounds).selectExpr(f"CAST(id % {events} AS INT) + 1 AS held", f"CAST(id div {events} AS INT) + 1 AS rnd"))
    p = points.crossJoin(tasks()).groupBy("held", "rnd")
    r = routes.select(*ROUTE_ROW, *ROUTE).crossJoin(tasks()).groupBy("held", "rnd")

    def run(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return _round(a.sort_values(ORDER, ignore_index=True), b.sort_values([*ORDER, "signature"], ignore_index=True), int(key[0]), int(key[1]))

    return p.cogroup(r).applyInPandas(run, ERRORS)


def summary(errors: DataFrame) -> DataFrame:
    """Average and worst error by method and metric, and the share of candidates chosen."""
    by = errors.groupBy("method", "metric", "event_id").agg(F.avg("ae").alias("m"), F.sum("ae").alias("s"), F.count("*").alias("n"), F.avg("chosen").alias("c"))
    return by.groupBy("method", "metric").agg(F.round(F.sum("s") / F.sum("n"), 4).alias("mae_average"), F.round(F.max("m"), 4).alias("mae_worst"), F.round(F.avg("c"), 4).alias("chosen_share"))
