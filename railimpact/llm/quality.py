"""Quality by histogram gradient-boosted trees over document statistics.

Statistics of the whole text are binned at quantiles of the training rows; trees grow on histograms of
gradients; the finished trees are flattened into arrays, and numpy walks all rows of a batch through all
trees level by level.  The model learns from at most `max_rows` labelled rows outside the held-out fold, in
order of a hash of doc_id (a parameter); all documents are scored, from their text alone.

Defined cases: a null text counts as empty, an empty text has all statistics zero and is scored; null labels
and labels without a document teach nothing; with no label of one kind all scores are the smoothed share of
label 1; repeated rows are scored each; empty in, empty out; further columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

from .toxicity import held_out, labelled_sample
from .words import each_text

STATISTICS = ("log_bytes", "log_words", "mean_word", "longest_word", "upper", "digit", "space", "other_ascii", "wide", "stop", "comma", "distinct_words", "repeated_next", "lines", "distinct_lines", "packed", "byte_entropy", "top_word", "lower_start", "mark_ends")

_CLASS = np.zeros(256, dtype=np.int64)
_CLASS[[9, 10, 11, 12, 13, 32]] = 0
_CLASS[33:127] = 4
_CLASS[48:58] = 2
_CLASS[65:91] = 1
_CLASS[97:123] = 5
_CLASS[[46, 33, 63]] = 6
_CLASS[[44, 59]] = 7
_CLASS[128:] = 3


def statistics(text: str | None) -> np.ndarray:
    out = np.zeros(len(STATISTICS))
    data = (text or "").encode("utf-8", "surrogatepass")
    words = data.split()
    if not words:
        out[0] = np.log1p(len(data))
        return out
    n, m = len(data), len(words)
    count = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    kind = np.bincount(_CLASS, weights=count, minlength=8) / n
    p = count[count > 0] / n
    sizes = list(map(len, words))
    seen: dict[bytes, int] = {}
    for w in words:
        seen[w] = seen.get(w, 0) + 1
    lines = [x for x in data.split(b"\n") if x.strip()]
    ends = sum(1 for w in words if w[-1:] in b"!*%&$#|")
    out[:] = (np.log1p(n), np.log1p(m), n / m, max(sizes), kind[1], kind[2], kind[0], kind[4], kind[3], kind[6], kind[7], len(seen) / m, sum(map(bytes.__eq__, words, words[1:])) / m, np.log1p(len(lines)), len(set(lines)) / len(lines), len(zlib.compress(data, 1)) / n, -(p * np.log2(p)).sum(), max(seen.values()) / m, sum(1 for w in words if 97 <= w[0] < 123) / m, ends / m)
    return out


@dataclass(frozen=True)
class BoostParams:
    trees: int = 60
    depth: int = 4
    bins: int = 64
    rate: float = 0.2
    l2: float = 1.0
    least: int = 10
    max_rows: int = 6000


class FlatTrees:
    """All trees as arrays: feature and threshold of each inner node (heap order), value of each leaf."""

    def __init__(self, base: float, feature: np.ndarray, threshold: np.ndarray, value: np.ndarray):
        self.base, self.feature, self.threshold, self.value = base, feature, threshold, value

    def logits(self, x: np.ndarray) -> np.ndarray:
        trees, inner = self.feature.shape
        at = np.zeros((len(x), trees), dtype=np.int64)
        row, tree = np.arange(len(x))[:, None], np.arange(trees)[None, :]
        while trees and (at < inner).all() and len(x):
            at = 2 * at + 1 + (x[row, self.feature[tree, at]] > self.threshold[tree, at])
        return self.base + (self.value[tree, at - inner].sum(axis=1) if trees else np.zeros(len(x)))

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x), -500, 500)))


def boost(x: np.ndarray, y: np.ndarray, p: BoostParams = BoostParams()) -> FlatTrees:
    """Second-order boosting of the logistic loss on per-feature histograms."""
    inner, leaves = (1 << p.depth) - 1, 1 << p.depth
    share = (y.sum() + 1) / (len(y) + 2)
    base = float(np.log(share / (1 - share)))
    if not 0 < y.sum() < len(y):
        return FlatTrees(base, np.zeros((0, inner), int), np.zeros((0, inner)), np.zeros((0, leaves)))
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, p.bins)[1:-1])) for c in x.T]
    codes = np.stack([np.searchsorted(e, c, "left") for e, c in zip(edges, x.T)], axis=1)
    n, width = x.shape
    cells = codes + np.arange(width) * p.bins
    features, thresholds, values = (np.zeros((p.trees, k), dtype=t) for k, t in ((inner, np.int64), (inner, float), (leaves, float)))
    thresholds[:] = np.inf
    logit = np.full(n, base)
    for t in range(p.trees):
        prob = 1 / (1 + np.exp(-logit))
        grad, hess = prob - y, prob * (1 - prob)
        node = np.zeros(n, dtype=np.int64)
        for level in range(p.depth):
            count = 1 << level
            flat = (node[:, None] * (width * p.bins) + cells).ravel()
            g, h, c = (np.bincount(flat, weights=np.repeat(w, width), minlength=count * width * p.bins).reshape(count, width, p.bins).cumsum(axis=2) for w in (grad, hess, np.ones(n)))
            G, H, C = g[:, :1, -1:], h[:, :1, -1:], c[:, :1, -1:]
            gain = g**2 / (h + p.l2) + (G - g) ** 2 / (H - h + p.l2) - G**2 / (H + p.l2)
            gain[(c < p.least) | (C - c < p.least)] = -1
            for k, e in enumerate(edges):
                gain[:, k, len(e) :] = -1
            best = gain.reshape(count, -1).argmax(axis=1)
            f, b = best // p.bins, best % p.bins
            ok = gain.reshape(count, -1).max(axis=1) > 1e-9
            at = count - 1 + np.arange(count)
            features[t, at] = np.where(ok, f, 0)
            thresholds[t, at] = [edges[f[i]][b[i]] if ok[i] else np.inf for i in range(count)]
            node = 2 * node + (ok[node] & (codes[np.arange(n), f[node]] > b[node]))
        g, h = (np.bincount(node, weights=w, minlength=leaves) for w in (grad, hess))
        values[t] = -p.rate * g / (h + p.l2)
        logit += values[t][node]
    return FlatTrees(base, features, thresholds, values)


_ROWS = "doc_id long, y int, x array<double>"


def train_quality(docs: DataFrame, labels: DataFrame, p: BoostParams = BoostParams(), folds: int = 3, held: int = 1) -> FlatTrees:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = [statistics(t) for t in each_text(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "y", "x"])

    rows = labelled_sample(docs, labels, "quality", folds, held, p.max_rows).mapInArrow(run, _ROWS).collect()
    rows.sort(key=lambda r: (r.doc_id, r.x))
    return boost(np.array([r.x for r in rows]).reshape(len(rows), len(STATISTICS)), np.array([r.y for r in rows], dtype=float), p)


def score_quality(docs: DataFrame, model: FlatTrees, folds: int = 3, held: int = 1, keep: tuple[str, ...] = ()) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted, and the columns named in keep.

    A kept column with the name of one of the first four comes out with `doc_` before it.
    """
    results = ("doc_id", "held_out", "score", "predicted")
    row = F.struct(F.col("doc_id").cast("long").alias("doc_id"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(keep)])
    rows = docs.select(F.col("text").cast("string").alias("body"), row.alias("row"), held_out(folds, held).alias("held_out"))
    schema = StructType([*rows.schema.fields[1:], StructField("score", DoubleType()), StructField("predicted", IntegerType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = np.array([statistics(t) for t in each_text(b.column(0))]).reshape(b.num_rows, len(STATISTICS))
            s = model.scores(x)
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], schema.names)

    out = rows.mapInArrow(run, schema)
    name = lambda c: f"doc_{c}" if c in results else c
    return out.select("row.doc_id", *results[1:], *[F.col(f"row.c{i}").alias(name(c)) for i, c in enumerate(keep)])
