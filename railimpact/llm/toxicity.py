"""Toxicity by subword-bag embeddings averaged into a linear softmax, trained jointly in numpy.

A text is the bag of the character n-grams of its words, hashed into a fixed number of embedding rows.  Its
vector is the average of those rows, weighted by how rare each subword is among the training texts and brought
to unit weight; two weights a dimension turn the vector into the logits of a softmax.  Rows and softmax learn
together, text by text, by gradient steps that shrink to nothing.  A misspelling shares most n-grams with its
word, so it lands near it unseen.  Subwords that few training texts hold are left out.

The model learns from at most `max_rows` labelled rows outside the held-out fold, taken in order of a hash of
doc_id; this bound is a parameter, and all documents are scored.  Text is the only input of a score.

Defined cases: a null, empty or blank text has the logit of the bias alone; labels that are null or whose
document is missing teach nothing; with no label of one kind every score is the smoothed share of label 1;
repeated rows are scored each; an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGE = ".,;:!?\"'()[]{}*%&$#"


@dataclass(frozen=True)
class ToxicityParams:
    buckets: int = 1 << 18
    width: int = 4
    sizes: tuple[int, ...] = (3, 4, 5)
    epochs: int = 8
    rate: float = 0.25
    positive: float = 2.0
    least: int = 5
    max_rows: int = 8000
    seed: int = 11


def subwords(token: str, p: ToxicityParams) -> list[int]:
    """The buckets of a token's distinct character n-grams, in no order."""
    w = f"<{token.strip(EDGE)}>"
    if w.isascii():  # one sign is one byte: cut bytes, not signs
        w = w.encode()
    data = {w}
    for k in p.sizes:
        data.update([w[i : i + k] for i in range(len(w) - k + 1)])
    if isinstance(w, str):
        data = [x.encode("utf-8", "surrogatepass") for x in data]
    return [x % p.buckets for x in map(zlib.crc32, data)]


class SubwordBags(dict):
    """Token -> its known subwords, remembered up to a bound; a text -> its subwords and their weights."""

    bound = 400_000

    def __init__(self, p: ToxicityParams, rarity: np.ndarray | None = None):
        self.p, self.rarity = p, rarity

    def __missing__(self, token: str) -> np.ndarray:
        x = np.array(subwords(token, self.p), dtype=np.int64)
        self[token] = x = x if self.rarity is None else x[self.rarity[x] > 0]
        return x

    def counts(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        if len(self) > self.bound:
            self.clear()
        words = (text or "").lower().split()
        if not words:
            return np.empty(0, dtype=np.int64), np.empty(0)
        return np.unique(np.concatenate(list(map(self.__getitem__, words))), return_counts=True)

    def weights(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        rows, count = self.counts(text)
        x = count * self.rarity[rows]
        return rows, x / np.sqrt((x * x).sum() or 1.0)


class SubwordSoftmax:
    def __init__(self, p: ToxicityParams = ToxicityParams()):
        self.p = p
        self.rarity = np.zeros(p.buckets)
        self.emb = np.zeros((p.buckets, p.width))
        self.out = np.zeros((p.width, 2))
        self.bias = np.zeros(2)

    def fit(self, texts: list[str | None], labels: np.ndarray) -> SubwordSoftmax:
        p, rng = self.p, np.random.default_rng(self.p.seed)
        share = (labels.sum() + 1) / (len(labels) + 2)
        self.bias[:] = 0, np.log(share / (1 - share))
        if not 0 < labels.sum() < len(labels):
            return self
        spread, bags = np.zeros(p.buckets, dtype=np.int64), SubwordBags(p)
        for t in texts:
            spread[bags.counts(t)[0]] += 1
        self.rarity = np.where(spread >= p.least, np.log((len(texts) + 1) / (spread + 1)), 0.0) ** 2
        bags = SubwordBags(p, self.rarity)
        rows = [bags.weights(t) for t in texts]
        self.emb = rng.normal(0, 0.05, self.emb.shape) * (self.rarity > 0)[:, None]
        self.out = rng.normal(0, 0.5, self.out.shape)
        steps, done = p.epochs * len(rows), 0
        for _ in range(p.epochs):
            for i in rng.permutation(len(rows)):
                at, x = rows[i]
                rate = p.rate * (1 - done / steps) * (p.positive if labels[i] else 1.0)
                done += 1
                hidden = x @ self.emb[at]
                logit = hidden @ self.out + self.bias
                prob = np.exp(logit - logit.max())
                err = prob / prob.sum()
                err[int(labels[i])] -= 1
                back = self.out @ err
                self.out -= rate * np.outer(hidden, err)
                self.emb[at] -= 4 * rate * x[:, None] * back
                self.bias -= 0.1 * rate * err
        return self

    def flat(self) -> tuple[np.ndarray, np.ndarray, float]:
        """A rarity and one number a bucket, and the bias: averages are linear, so scoring needs no more."""
        return self.rarity, self.emb @ (self.out[:, 1] - self.out[:, 0]), float(self.bias[1] - self.bias[0])


class Scorer:
    def __init__(self, rarity: np.ndarray, values: np.ndarray, bias: float, p: ToxicityParams):
        self.bags, self.values, self.bias = SubwordBags(p, rarity), values, bias

    def __call__(self, text: str | None) -> float:
        at, x = self.bags.weights(text)
        return float(1 / (1 + np.exp(-np.clip(x @ self.values[at] + self.bias, -500, 500))))


def labelled_sample(docs: DataFrame, labels: DataFrame, column: str, folds: int, held: int, max_rows: int) -> list:
    """At most max_rows (text, label) rows outside the held-out fold, first in order of a hash of doc_id."""
    fold = F.crc32(F.col("doc_id").cast("string")) % folds
    picked = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(column).cast("int").alias("y")).where("y IS NOT NULL AND doc_id IS NOT NULL").where(fold != held)
    picked = picked.groupBy("doc_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    got = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id")
    return got.select("doc_id", "text", "y")


def held_out(folds: int, held: int):
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % folds == held, F.lit(False))


def train_toxicity(docs: DataFrame, labels: DataFrame, p: ToxicityParams = ToxicityParams(), folds: int = 5, held: int = 0) -> SubwordSoftmax:
    rows = labelled_sample(docs, labels, "toxic", folds, held, p.max_rows).collect()
    rows.sort(key=lambda r: (r.doc_id, r.text or ""))
    return SubwordSoftmax(p).fit([r.text for r in rows], np.array([r.y for r in rows]))


def score_toxicity(docs: DataFrame, model: SubwordSoftmax, folds: int = 5, held: int = 0) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted."""
    rarity, values, bias = model.flat()
    shared, p = docs.sparkSession.sparkContext.broadcast((rarity.astype(np.float32), values.astype(np.float32))), model.p

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = Scorer(*shared.value, bias, p)
        for b in batches:
            s = [score(t) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(s, pa.float64()), pa.array([int(x >= 0.5) for x in s], pa.int32())], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(folds, held).alias("held_out"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
