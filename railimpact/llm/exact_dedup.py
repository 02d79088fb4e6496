"""Exact dedup over a cuckoo-filter index of live digests.

Texts are equal when identical after every run of the six ASCII white-space characters becomes one space.
The JVM digests the normalised text; the index decides which rows are copies, twice by the same code: each task
first indexes its own rows and hands on one entry per text (so a text that fills a third of the corpus reaches
its bucket as one row per task and `most` live entries), then each bucket of digests indexes those entries.

A key is 40 bytes: a 64-bit hash that names the filter's seats, and the content it is verified against, the
SHA-256 of the whole text.  A filter miss proves a text new.  A hit, which may be another text's fingerprint, is
looked up among the bucketed keys; only an equal key is a copy.  If the copy has the smaller doc_id, the live entry is
deleted and the smaller one inserted in its place.  An insertion that finds no seat doubles the filter and
reseats it from the stored keys.

A bucket holds one key a distinct text; `buckets` (the session's shuffle partitions, if not given) bounds its
memory, at about 300 bytes a key.

Defined cases: null counts as the empty text; empty and blank texts are texts like others (a blank one
equals a single space); repeated rows are copies; of equal rows the smallest non-null doc_id stays (all
null: each such row has a null keep_id and kept false); further columns are ignored; empty in, empty out.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPACE_RUN = r"[\x20\x09-\x0D]+"


class CuckooIndex:
    """A set of live digests (bytes, 8 at least) with a cuckoo filter in front of exact bucketed keys.

    `values` maps each live digest to what the caller keeps for it.  The filter holds 16-bit fingerprints,
    four to a bucket, each in one of two buckets that name each other, so a digest can be deleted.
    """

    seats, kicks = 4, 64

    def __init__(self, buckets: int = 256):
        self.values: dict[bytes, object] = {}
        self.resizes = 0
        self._clear(1 << max(1, (buckets - 1).bit_length()))

    def _clear(self, buckets: int) -> None:
        self.mask = buckets - 1
        self.table: list[list[int]] = [[] for _ in range(buckets)]

    def _places(self, digest: bytes) -> tuple[int, int, int]:
        mark = int.from_bytes(digest[:2], "little") or 1
        one = int.from_bytes(digest[2:8], "little") & self.mask
        return mark, one, (one ^ mark * 0x5BD1E995) & self.mask

    def may_hold(self, digest: bytes) -> bool:
        mark, one, two = self._places(digest)
        return mark in self.table[one] or mark in self.table[two]

    def __contains__(self, digest: bytes) -> bool:
        return self.may_hold(digest) and digest in self.values

    def __len__(self) -> int:
        return len(self.values)

    def _seat(self, digest: bytes) -> bool:
        mark, one, two = self._places(digest)
        for at in (one, two):
            if len(self.table[at]) < self.seats:
                self.table[at].append(mark)
                return True
        at = two
        for turn in range(self.kicks):
            row = self.table[at]
            mark, row[turn % self.seats] = row[turn % self.seats], mark
            at = (at ^ mark * 0x5BD1E995) & self.mask
            if len(self.table[at]) < self.seats:
                self.table[at].append(mark)
                return True
        return False

    def insert(self, digest: bytes, value: object = None) -> bool:
        """True if the digest was not live; a live one keeps its value."""
        if digest in self:
            return False
        self.values[digest] = value
        if not self._seat(digest):
            self._grow()
        return True

    def _grow(self) -> None:
        buckets = 2 * (self.mask + 1)
        while True:
            self.resizes += 1
            self._clear(buckets)
            if all(map(self._seat, self.values)):
                return
            buckets *= 2

    def delete(self, digest: bytes) -> bool:
        """Only a verified live digest is taken out, so no other key loses its fingerprint's last copy."""
        if digest not in self:
            return False
        del self.values[digest]
        mark, one, two = self._places(digest)
        self.table[one if mark in self.table[one] else two].remove(mark)
        return True


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE_RUN, " ")


def _lower(a: int | None, b: int | None) -> int | None:
    return b if a is None else a if b is None else min(a, b)


def _live(index: CuckooIndex, size: int = 20_000) -> Iterator[pa.RecordBatch]:
    entries = list(index.values.items())
    for i in range(0, len(entries), size):
        part = entries[i : i + size]
        columns = pa.array([k for k, _ in part], pa.binary()), pa.array([d for _, (d, _) in part], pa.int64()), pa.array([c for _, (_, c) in part], pa.int64())
        yield pa.RecordBatch.from_arrays(list(columns), ["key", "keep_id", "group_size"])


def _indexed(most: int | None = None):
    """(key, smallest doc_id, rows) of every live key; past `most` keys the index is handed on and begun anew."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = CuckooIndex()
        for b in batches:
            for key, doc, count in zip(*(b.column(i).to_pylist() for i in range(3))):
                if index.insert(key, (doc, count)):
                    continue
                held, n = index.values[key]
                low = _lower(held, doc)
                if low == held:
                    index.values[key] = (held, n + count)
                else:
                    index.delete(key)
                    index.insert(key, (low, n + count))
            if most and len(index) > most:
                yield from _live(index)
                index = CuckooIndex()
        yield from _live(index)

    return run


def exact_groups(docs: DataFrame, buckets: int | None = None, most: int = 100_000) -> DataFrame:
    """Per row: doc_id, keep_id, group_size, kept, text_sha256."""
    spark = docs.sparkSession
    n = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
    entry = "key binary, keep_id long, group_size long"
    text = normalised(F.col("text").cast("string"))
    key = F.concat(F.unhex(F.lpad(F.hex(F.xxhash64(text)), 16, "0")), F.unhex(F.sha2(text, 256)))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), key.alias("key"))
    own = rows.select("key", "doc_id", F.lit(1).cast("long").alias("n")).mapInArrow(_indexed(most), entry)
    live = own.repartition(n, "key").mapInArrow(_indexed(), entry)
    out = rows.join(live, "key")
    kept = F.coalesce(F.col("doc_id") == F.col("keep_id"), F.lit(False)).alias("kept")
    return out.select("doc_id", "keep_id", "group_size", kept, F.lower(F.hex(F.substring("key", 9, 32))).alias("text_sha256"))
