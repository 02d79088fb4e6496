"""Benchmark decontamination by SimHash windows and a multi-index of Hamming blocks.

Every benchmark item is a fingerprint of its word shingles.  A document's windows of exactly an item's size
are fingerprinted from running sums of bit votes; a document shorter than an item is one window, compared with
that item as it is (a passage less some words).  Windows that share no shingle with any item cannot reach
the similarity, so votes are summed only around positions whose shingle some item holds; nothing else is
skipped.  The index cuts fingerprints into blocks and files each item under every block value within one bit,
so with eight blocks every item within fifteen bits of a window is found.  Candidates are then compared on
their shingles, each weighted by how few items hold it.

The benchmark is broadcast behind a check of its size; more items than `max_items`, or more text than
`max_bytes`, are searched in slices.

Defined cases: null and empty texts are clean; items without words match nothing; an item of fewer words than
a shingle is one shingle of its own length; repeated rows and repeated items are each answered; further
columns are ignored; empty documents or an empty benchmark give no hits, and every document is returned.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, LongType, StringType, StructField, StructType

from .words import WordHasher, each_text, windows

WORD = re.compile(r"\w+")
BLOCKS, RADIUS = 8, 15


def _words(text: str | None) -> list[str]:
    return WORD.findall(text.lower()) if text else []


class _Hasher(WordHasher):
    def __missing__(self, word: str) -> int:
        import xxhash

        h = self[word] = xxhash.xxh64_intdigest(word.encode("utf-8", "surrogatepass"))
        return h


def votes(shingles: np.ndarray) -> np.ndarray:
    bits = np.unpackbits(shingles.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return bits.astype(np.int32) * 2 - 1


def packed(sums: np.ndarray) -> np.ndarray:
    return np.packbits(sums > 0, axis=1, bitorder="little").view("<u8").ravel()


class HammingBlocks:
    """Fingerprints filed under each block's value and its one-bit neighbours: finds all within RADIUS bits."""

    def __init__(self, prints: np.ndarray):
        self.prints = prints
        flips = np.array([0, *(1 << i for i in range(8))])
        parts = prints.view(np.uint8).reshape(-1, BLOCKS)
        self.tables = []
        for j in range(BLOCKS):
            key, item = (parts[:, j, None] ^ flips[None, :]).ravel(), np.repeat(np.arange(len(prints)), 9)
            order = np.argsort(key, kind="stable")
            self.tables.append((np.searchsorted(key[order], np.arange(257)), item[order]))

    def within(self, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(query, item) index pairs at most RADIUS bits apart."""
        parts = np.ascontiguousarray(queries).view(np.uint8).reshape(-1, BLOCKS)
        found = []
        for j, (at, item) in enumerate(self.tables):
            lo, hi = at[parts[:, j]], at[parts[:, j].astype(np.int64) + 1]
            width = hi - lo
            q = np.repeat(np.arange(len(queries)), width)
            i = item[np.arange(len(q)) - np.repeat(np.cumsum(width) - width, width) + np.repeat(lo, width)]
            near = np.bitwise_count(queries[q] ^ self.prints[i]) <= RADIUS
            found.append(q[near] * len(self.prints) + i[near])
        both = np.unique(np.concatenate(found))
        return both // max(1, len(self.prints)), both % max(1, len(self.prints))


class Benchmark:
    def __init__(self, items: list[tuple[int, str | None]], k: int, percent: int):
        self.k, self.percent, self.hasher = k, percent, _Hasher()
        kept = [(i, w) for i, t in items if (w := _words(t))]
        self.ids = np.array([i for i, _ in kept], dtype=np.int64)
        self.size = np.array([len(w) for _, w in kept], dtype=np.int64)
        self.sets = [windows(self.hasher.hashes(w), k) for _, w in kept]
        holders: dict[int, int] = {}
        for s in self.sets:
            for h in set(s.tolist()):
                holders[h] = holders.get(h, 0) + 1
        self.weight = {h: float(np.log(1 + len(kept) / c)) for h, c in holders.items()}
        self.other = float(np.log(1 + max(1, len(kept))))
        self.known = {int(w): np.array(sorted({h for s, n in zip(self.sets, self.size) if min(n, k) == w for h in s.tolist()}), dtype=np.uint64) for w in {min(int(n), k) for n in self.size}}
        # One index per item size: a window is only ever compared with items of its own size.
        self.index = {}
        for size in np.unique(self.size):
            at = np.flatnonzero(self.size == size)
            self.index[int(size)] = (at, HammingBlocks(packed(np.stack([votes(self.sets[i]).sum(axis=0) for i in at]))))

    def similarity(self, window: np.ndarray, item: int) -> float:
        a, b = set(window.tolist()), set(self.sets[item].tolist())
        w = lambda hs: sum(self.weight.get(h, self.other) for h in sorted(hs))
        union = w(a | b)
        return w(a & b) / union if union else 0.0

    def hits(self, text: str | None) -> dict[int, float]:
        """Item ids whose similarity to some window of the item's size reaches percent, with the best one."""
        words = _words(text)
        out: dict[int, float] = {}
        if not words or not self.index:
            return out
        hashes = self.hasher.hashes(words)
        for width, known in self.known.items():
            if len(words) < width:
                continue
            s = windows(hashes, width)
            place = np.minimum(np.searchsorted(known, s), len(known) - 1)
            anchors = np.flatnonzero(known[place] == s)
            if not len(anchors):
                continue
            sizes = np.unique(self.size[np.minimum(self.size, self.k) == width])
            reach = int(sizes[-1])
            cuts = np.flatnonzero(np.diff(anchors) > reach)
            for lo, hi in zip(np.r_[0, cuts + 1], np.r_[cuts, len(anchors) - 1]):
                self._region(s, max(0, anchors[lo] - reach), min(len(s), anchors[hi] + reach + 1), width, sizes, out)
            for size in sizes[sizes > len(words)]:
                self._whole(s, int(size), out)
        return out

    def _whole(self, s: np.ndarray, size: int, out: dict[int, float]) -> None:
        """A text of fewer words than the items of this size is one window."""
        at_size, index = self.index[size]
        for item in at_size[index.within(packed(votes(s).sum(axis=0)[None, :]))[1]].tolist():
            self._meet(s, item, out)

    def _meet(self, window: np.ndarray, item: int, out: dict[int, float]) -> None:
        got = self.similarity(window, item)
        if got * 100 >= self.percent:
            name = int(self.ids[item])
            out[name] = max(out.get(name, 0.0), got)

    def _region(self, s: np.ndarray, begin: int, end: int, width: int, sizes: np.ndarray, out: dict[int, float]) -> None:
        for at in range(begin, end, 4096):
            stop = min(end, at + 4096 + int(sizes[-1]))
            sums = np.concatenate([np.zeros((1, 64), dtype=np.int32), votes(s[at:stop]).cumsum(axis=0, dtype=np.int32)])
            for size in sizes:
                n = int(size) - width + 1
                first = min(at + 4096, end, stop - n + 1) - at
                if first <= 0:
                    continue
                at_size, index = self.index[int(size)]
                q, i = index.within(packed(sums[n : n + first] - sums[:first]))
                for a, item in zip(q.tolist(), at_size[i].tolist()):
                    self._meet(s[at + a : at + a + n], item, out)


class _Kept:
    """The index of the last benchmark a worker process saw: built once a process, not once a task."""

    asked: tuple = ()
    built: Benchmark | None = None

    @classmethod
    def of(cls, items, k: int, percent: int) -> Benchmark:
        if not cls.asked or cls.asked[0] is not items or cls.asked[1:] != (k, percent):
            cls.asked, cls.built = (items, k, percent), Benchmark(items.value, k, percent)
        return cls.built


def _tagger(items, k: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            bench = _Kept.of(items, k, percent)
            found = [sorted(bench.hits(t).items()) for t in each_text(b.column(0))]
            ids = pa.array([[i for i, _ in f] for f in found], pa.list_(pa.int64()))
            best = pa.array([max((x for _, x in f), default=0.0) for f in found], pa.float64())
            yield pa.RecordBatch.from_arrays([*b.columns, ids, best], [*b.schema.names, "items", "similarity"])
            bench.hasher.clear()  # the index outlives the task, its memo of words does not need to

    return run


def contaminated(docs: DataFrame, benchmark: DataFrame, words: int = 5, percent: int = 80, max_items: int = 200_000, max_bytes: int = 1 << 28, keep: tuple[str, ...] = ()) -> DataFrame:
    """Per row: doc_id (and the columns of keep), items (ids found in it, ascending), similarity (the best, else 0).

    A kept column named items or similarity comes out under its name with `doc_` before it.
    The benchmark is searched in slices of at most about `max_items` items and `max_bytes` of text, one pass over
    the texts each.
    """
    bench = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id IS NOT NULL")
    total, size = bench.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    slices = max(1, -(-total // max_items), -(-size // max_bytes))
    row = F.struct(F.col("doc_id").cast("long").alias("doc_id"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(keep)])
    out = docs.select(F.col("text").cast("string").alias("text"), row.alias("row"))
    schema = StructType([*out.schema.fields, StructField("items", ArrayType(LongType())), StructField("similarity", DoubleType())])
    for i in range(slices):
        part = bench.where(F.pmod(F.xxhash64("item_id"), F.lit(slices)) == i).collect()
        items = docs.sparkSession.sparkContext.broadcast(sorted(((r.item_id, r.text) for r in part), key=lambda r: (r[0], r[1] or "")))
        if i:  # the row carries what earlier slices found
            row = F.struct(F.col("row"), F.col("items"), F.col("similarity"))
            fields = [StructField("text", StringType()), StructField("row", StructType(schema.fields[1:]))]
            out = out.select("text", row.alias("row")).mapInArrow(_tagger(items, words, percent), StructType([*fields, *schema.fields[2:]]))
            both = F.array_sort(F.array_union("row.items", "items")).alias("items")
            out = out.select("text", F.col("row.row").alias("row"), both, F.greatest("row.similarity", "similarity").alias("similarity"))
        else:
            out = out.mapInArrow(_tagger(items, words, percent), schema)
    name = lambda c: f"doc_{c}" if c in ("items", "similarity") else c
    return out.select("row.doc_id", *[F.col(f"row.c{i}").alias(name(c)) for i, c in enumerate(keep)], "items", "similarity")
