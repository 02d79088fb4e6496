"""Both feature domains on a plane, and how much the events' clouds overlap there."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK = 1024


def axes(count: float, total: np.ndarray, outer: np.ndarray, k: int = 2) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Means, deviations and the k main axes of standardised columns from their sums and sums of products."""
    mean = total / count
    cov = outer / count - np.outer(mean, mean)
    sd = np.sqrt(np.maximum(np.diag(cov), 0))
    sd = np.where(sd > 1e-9, sd, 1.0)
    _, vectors = np.linalg.eigh(cov / np.outer(sd, sd))
    main = vectors[:, ::-1][:, :k]
    return mean, sd, main * np.sign(main[np.abs(main).argmax(0), range(main.shape[1])])


def plane(points: DataFrame) -> DataFrame:
    """points(event_id, o, d, f) -> event_id, o, d, pc1, pc2: main axes of the standardised features.

    The sums come as one row a partition, so the driver sees a matrix of the features' number, whatever the points.
    An axis' sign is that of its largest loading.
    """

    def sums(batches):
        for b in batches:
            if len(b):
                x = np.stack(b["f"].to_numpy())
                yield pd.DataFrame({"n": [len(x)], "total": [x.sum(0)], "outer": [(x.T @ x).ravel()]})

    parts = points.select("f").mapInPandas(sums, "n long, total array<double>, outer array<double>")
    whole = parts.select(F.size("total").alias("p"), "n", F.posexplode(F.concat("total", "outer")).alias("i", "x"))
    rows = whole.groupBy("p", "i").agg(F.sum("x").alias("x"), F.sum("n").alias("n")).orderBy("i").collect()
    if not rows:
        return points.selectExpr("event_id", "o", "d", "0.0D AS pc1", "0.0D AS pc2")
    p, x = rows[0].p, np.array([r.x for r in rows])
    mean, sd, main = axes(rows[0].n, x[:p], x[p:].reshape(p, p))
    weight, shift = main / sd[:, None], (mean / sd) @ main
    dot = lambda w: F.aggregate(F.zip_with("f", F.array(*map(F.lit, w.tolist())), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
    return points.select("event_id", "o", "d", *[(dot(weight[:, i]) - F.lit(float(shift[i]))).alias(f"pc{i + 1}") for i in range(2)])


def foreign_share(xy: np.ndarray, event: np.ndarray) -> np.ndarray:
    """Whether each point's nearest other point (ties: the first) is of another event, a block of points at a time."""
    out = np.zeros(len(xy), dtype=bool)
    for i in range(0, len(xy), BLOCK):
        d = ((xy[i : i + BLOCK, None] - xy[None]) ** 2).sum(2)
        d[np.arange(len(d)), np.arange(i, i + len(d))] = np.inf
        out[i : i + BLOCK] = event[d.argmin(1)] != event[i : i + BLOCK]
    return out


def overlap(planes: DataFrame) -> DataFrame:
    """planes(domain, event_id, o, d, pc1, pc2) -> domain, points, overlap: the share of points whose nearest
    neighbour on the plane is of another event.  A domain's points number stations squared times events at most."""

    def run(p: pd.DataFrame) -> pd.DataFrame:
        p = p.sort_values(["event_id", "o", "d"], ignore_index=True)
        far = foreign_share(p[["pc1", "pc2"]].to_numpy(float), p["event_id"].to_numpy()) if len(p) > 1 else np.zeros(1)
        return pd.DataFrame({"domain": [p["domain"][0]], "points": [len(p)], "overlap": [round(float(far.mean()), 6)]})

    return planes.groupBy("domain").applyInPandas(run, "domain string, points long, overlap double")
