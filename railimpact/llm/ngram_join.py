"""N-gram Jaccard join through a count-vector R-tree.

A text's set holds its distinct k-word shingles.  Shingles are hashed into `groups`; the counts by group are
the set's point.  For two sets the shared shingles number at most the sum of the smaller counts, and for a
set against a box of points at most the sum of minima with the box's upper corner, so whole subtrees fall
away before any pair is made; what survives is verified on the full shingle sets.

Distribution.  Sets that link must share one of the few rarest shingles of either (prefix argument), so those
shingles are block keys and a tree is built per block.  Rarity comes from counters over hashed shingle
groups counted on the whole corpus (a fixed-size array: any total order keeps the argument exact).  Blocks
with the same members collapse into one.  Blocks larger than `tile` are cut into pairs of tiles.

Whole links without all pairs.  A pair that meets in several blocks belongs to the one of the least name: sets
carry the names of their blocks, so each pair is verified once, in one block, with no exchange of pairs.  Only
sets that a surviving pair needs carry their shingles there.  A block returns how many links each set has in it
and a spanning forest of them, so its rows are as many as its members, while every link is counted.

Defined cases: null or blank text has an empty set, size 0 and no link; repeated rows and equal texts share
one set; a null doc_id keeps its row with a null component unless a named document is in its group; further
columns are ignored; an empty table gives an empty table.  Sets are named by 64 bits of hash.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .storage import dropped, staged, tidied
from .words import WordHasher, each_text, mix, shingle_set

FAN = 16
CHUNKS = 64
HOT_ROWS = 1 << 20
#: Queries searched at a time, which bounds the pairs held.
QUERIES = 256
#: Rows of whole parts taken at a time.
PART_ROWS = 8192


def _sid(s: np.ndarray) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63)


def _slots(s: np.ndarray, counters: int) -> np.ndarray:
    return (s & np.uint64(counters - 1)).astype(np.int64)


def _profile(k: int, groups: int, counters: int):
    shift = np.uint64(64 - groups.bit_length() + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, total = WordHasher(), np.zeros(counters, dtype=np.uint32)
        for b in batches:
            n, sid, vec, slots = [], [], [], []
            for text in each_text(b.column(1)):
                s = shingle_set(hasher, text, k)
                n.append(len(s))
                if not len(s):
                    sid.append(None)
                    vec.append(None)
                    continue
                sid.append(_sid(s))
                c = np.bincount((s >> shift).astype(np.int64), minlength=groups)
                vec.append(np.minimum(c, 65535).astype("<u2").tobytes())
                slots.append(_slots(s, counters))
                if len(slots) == 512:
                    total += np.bincount(np.concatenate(slots), minlength=counters).astype(np.uint32)
                    slots = []
            if slots:
                total += np.bincount(np.concatenate(slots), minlength=counters).astype(np.uint32)
            yield pa.RecordBatch.from_arrays([pa.array([0] * len(n), pa.int32()), b.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(sid, pa.int64()), pa.array(vec, pa.binary())], ["kind", "doc_id", "n", "sid", "vec"])
        if total.any():
            parts = np.split(total, CHUNKS)
            yield pa.RecordBatch.from_arrays([pa.array([1] * CHUNKS, pa.int32()), pa.array(range(CHUNKS), pa.int64()), pa.array([0] * CHUNKS, pa.int64()), pa.array([None] * CHUNKS, pa.int64()), pa.array([p.tobytes() for p in parts], pa.binary())], ["kind", "doc_id", "n", "sid", "vec"])

    return run


def _summed(pdf):
    import pandas as pd

    total = sum(np.frombuffer(v, dtype=np.uint32).astype(np.uint64) for v in pdf["vec"])
    return pd.DataFrame({"chunk": [int(pdf["doc_id"].iloc[0])], "vec": [np.minimum(total, 2**32 - 1).astype(np.uint32).tobytes()]})


def _prefixes(k: int, percent: int, counts):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, seen, rarity = WordHasher(), set(), counts.value
        for b in batches:
            keys, sids, core = [], [], []
            for text in each_text(b.column(0)):
                s = shingle_set(hasher, text, k)
                n = len(s)
                if not n or (sid := _sid(s)) in seen:
                    continue
                seen.add(sid)
                probe = n + (-percent * n) // 100 + 1
                index = n + (-2 * percent * n) // (100 + percent) + 1
                order = np.lexsort((s, rarity[_slots(s, len(rarity))]))[:probe]
                keys.append(s[order])
                sids.append(np.full(probe, sid, dtype=np.int64))
                core.append(np.arange(probe) < index)
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.concatenate(sids)), pa.array(np.concatenate(core))], ["key", "sid", "core"])

    return run


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (key, sid) -> members of keys with two sets or more, under a name that equal member lists share."""

    def out(bkey, sid):
        return pa.RecordBatch.from_arrays([pa.array(bkey.view(np.int64)), pa.array(sid)], ["bkey", "sid"])

    def closed(key, sid, core):
        new = np.r_[True, (key[1:] != key[:-1]) | (sid[1:] != sid[:-1])]
        at = np.flatnonzero(new)
        core = np.logical_or.reduceat(core, at)
        key, sid = key[at], sid[at]
        at = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        size = np.diff(np.r_[at, len(key)])
        h = mix(sid.view(np.uint64))
        name = mix(np.bitwise_xor.reduceat(h, at) + mix(sid[at].view(np.uint64)) + size.astype(np.uint64))
        good = (size > 1) & np.logical_or.reduceat(core, at)
        at = np.flatnonzero(good)
        _, one = np.unique(name[at], return_index=True)
        good[:] = False
        good[at[one]] = True
        rows = np.repeat(good, size)
        return np.repeat(name, size)[rows], sid[rows]

    held = None
    hot = None
    for b in batches:
        now = [b.column(0).to_numpy(), b.column(1).to_numpy(), b.column(2).to_numpy(zero_copy_only=False)]
        if not len(now[0]):
            continue
        held = now if held is None else [np.concatenate(x) for x in zip(held, now)]
        last = held[0][-1]
        cut = int(np.searchsorted(held[0], last))
        if hot is not None:
            end = int(np.searchsorted(held[0], hot, "right"))
            if end:
                yield out(np.full(end, mix(np.array([hot]).view(np.uint64))[0]), held[1][:end])
                held = [x[end:] for x in held]
                cut = max(0, cut - end)
            if len(held[0]) == 0:
                held = None
                continue
            hot = None
        if cut:
            bkey, sid = closed(*(x[:cut] for x in held))
            if len(sid):
                yield out(bkey, sid)
            held = [x[cut:] for x in held]
        if len(held[0]) > HOT_ROWS:
            hot = last
            yield out(np.full(len(held[0]), mix(np.array([hot]).view(np.uint64))[0]), held[1])
            held = None
    if held is not None and len(held[0]):
        bkey, sid = closed(*held)
        if len(sid):
            yield out(bkey, sid)


class CountTree:
    """STR-packed R-trees over many blocks at once: level by level, every node is a box of FAN children.

    points must be sorted by (block, n); boxes keep the upper corner and the range of n.
    """

    def __init__(self, block: np.ndarray, n: np.ndarray, points: np.ndarray):
        self.block, self.n, self.points = block, n, points
        self.levels = []
        owner, hi, lo_n, hi_n = block, points, n, n
        while True:
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            size = np.diff(np.r_[starts, len(owner)])
            if self.levels and (size == 1).all():
                break
            within = np.arange(len(owner)) - np.repeat(starts, size)
            at = np.flatnonzero(within % FAN == 0)
            end = np.r_[at[1:], len(owner)]
            owner, hi = owner[at], np.maximum.reduceat(hi, at, axis=0)
            lo_n, hi_n = np.minimum.reduceat(lo_n, at), np.maximum.reduceat(hi_n, at)
            self.levels.append((at, end, hi, lo_n, hi_n))
        self.roots = np.searchsorted(owner, block)

    def shared(self, q: np.ndarray, corner: np.ndarray, p: np.ndarray) -> np.ndarray:
        out = np.empty(len(q), dtype=np.int64)
        for i in range(0, len(q), 65536):
            j = slice(i, i + 65536)
            out[j] = np.minimum(self.points[q[j]], corner[p[j]]).sum(axis=1, dtype=np.int64)
        return out

    def search(self, q: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pairs (q, p), p after q, that the bound lets through, with their bound."""
        node = self.roots[q]
        for at, end, hi, lo_n, hi_n in reversed(self.levels):
            nq = self.n[q]
            ok = (lo_n[node] * percent <= 100 * nq) & (hi_n[node] >= nq)
            q, node, nq = q[ok], node[ok], nq[ok]
            ok = self.shared(q, hi, node) * (100 + percent) >= percent * (nq + np.maximum(lo_n[node], nq))
            q, node = q[ok], node[ok]
            width = end[node] - at[node]
            q = np.repeat(q, width)
            node = np.arange(len(q)) - np.repeat(np.cumsum(width) - width, width) + np.repeat(at[node], width)
        ok = (node > q) & (self.n[node] * percent <= 100 * self.n[q])
        q, p = q[ok], node[ok]
        bound = self.shared(q, self.points, p)
        ok = bound * (100 + percent) >= percent * (self.n[q] + self.n[p])
        return q[ok], p[ok], bound[ok]


def _by_block(handle, most_rows: int, weigh=None):
    """Feed whole blocks to handle: rows come sorted by their first column; a call gets several blocks or one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        weight = 0
        for b in batches:
            while b.num_rows:
                if weight < most_rows:
                    first = b
                    b = b.slice(b.num_rows)
                else:
                    change = np.flatnonzero(b.column(0).to_numpy() != held[-1].column(0)[-1].as_py())
                    cut = int(change[0]) if len(change) else b.num_rows
                    first, b = b.slice(0, cut), b.slice(cut)
                if first.num_rows:
                    held.append(first)
                    weight += weigh(first) if weigh else first.num_rows
                if b.num_rows:
                    yield handle(pa.Table.from_batches(held))
                    held, weight = [], 0
        if held:
            yield handle(pa.Table.from_batches(held))

    return run


class _Part:
    """Whole parts as arrays in the tree's order, from columns (part, sid, n, vec, bkey, tile, same, homes, ...)."""

    def __init__(self, t: pa.Table, groups: int):
        block, sid, n = (t.column(i).to_numpy() for i in (0, 1, 2))
        self.order = np.lexsort((sid, n, block))
        vec = t.column(3).to_pylist()
        points = np.frombuffer(b"".join(vec[i] for i in self.order), dtype="<u2").reshape(-1, groups)
        self.block, self.sid, self.n = block[self.order], sid[self.order], n[self.order]
        self.tree = CountTree(self.block, self.n, np.where(points == 65535, self.n[:, None], points).astype(np.int32))
        self.bkey, self.tile = t.column(4).to_numpy()[self.order], t.column(5).to_numpy()[self.order]
        self.same = t.column(6).to_numpy(zero_copy_only=False)[self.order]
        start, stop, homes = _flat(t.column(7), self.order)
        self.before = self._before(start, stop, homes)

    def _before(self, start: np.ndarray, stop: np.ndarray, homes: np.ndarray) -> np.ndarray:
        """Bits of the blocks of lesser name that two or more members of a part share."""
        size = stop - start
        row = np.repeat(np.arange(len(size)), size)
        home = homes[np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size) + np.repeat(start, size)]
        low = home < self.bkey[row]
        row, home = row[low], home[low]
        by = np.lexsort((home, self.block[row]))
        row, home = row[by], home[by]
        part = self.block[row]
        new = np.r_[True, (part[1:] != part[:-1]) | (home[1:] != home[:-1])][: len(row)]
        at = np.flatnonzero(new)
        many = np.diff(np.r_[at, len(row)]) > 1
        number = np.cumsum(many) - many  # of shared homes, over all parts
        lead = np.flatnonzero(np.r_[True, part[at][1:] != part[at][:-1]][: len(at)])
        number -= np.repeat(number[lead], np.diff(np.r_[lead, len(at)]))
        each = np.cumsum(new) - 1
        kept = many[each] if len(row) else np.zeros(0, dtype=bool)
        row, number = row[kept], number[each[kept]]
        bits = np.zeros((int(number.max()) // 64 + 1 if len(number) else 0, len(size)), dtype=np.uint64)
        np.bitwise_or.at(bits, (number // 64, row), np.uint64(1) << (number % 64).astype(np.uint64))
        return bits

    def pairs(self, percent: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Surviving pairs (q, p) that belong to this part, sorted by q."""
        for i in range(0, len(self.n), QUERIES):
            q, p, _ = self.tree.search(np.arange(i, min(i + QUERIES, len(self.n))), percent)
            ok = self.same[q] | (self.tile[q] != self.tile[p])
            q, p = q[ok], p[ok]
            for bits in self.before:
                ok = bits[q] & bits[p] == 0
                q, p = q[ok], p[ok]
            by = np.argsort(q, kind="stable")
            yield q[by], p[by]


def _flat(column, order: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A list column's (start, stop) in an order, and its values."""
    flat = column.combine_chunks()
    flat = flat if isinstance(flat, pa.ListArray) else flat.chunk(0)
    ends = flat.offsets.to_numpy()
    return ends[:-1][order], ends[1:][order], flat.values.to_numpy()


def _needed(percent: int, groups: int):
    """(part, sid, bkey, tile, same) of the members with a survivor: only their shingles are worth carrying."""

    def joined(t: pa.Table) -> pa.RecordBatch:
        m = _Part(t, groups)
        needed = np.zeros(len(m.n), dtype=bool)
        for q, p in m.pairs(percent):
            needed[q] = needed[p] = True
        columns = [x[needed] for x in (m.block, m.sid, m.bkey, m.tile, m.same)]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in columns], ["part", "sid", "bkey", "tile", "same"])

    return _by_block(joined, PART_ROWS)


def _verified(percent: int, groups: int):
    """Rows carry copies and shingles too.  Links that join two groups of the part as (a, b, null); per set the
    number of rows it links with here as (sid, null, n)."""

    def joined(t: pa.Table) -> pa.RecordBatch:
        m = _Part(t, groups)
        copies = t.column(8).to_numpy()[m.order]
        start, stop, values = _flat(t.column(9), m.order)
        values = values.view(np.uint64)  # sorted as such
        root, found, links = np.arange(len(m.n)), np.zeros(len(m.n), dtype=np.int64), []
        for q, p in m.pairs(percent):
            first = np.flatnonzero(np.r_[True, q[1:] != q[:-1]]) if len(q) else []
            for x, others in zip(q[first], np.split(p, first[1:])) if len(q) else ():
                mine = values[start[x] : stop[x]]
                for j in range(0, len(others), QUERIES):
                    part = others[j : j + QUERIES]
                    sizes = stop[part] - start[part]
                    theirs = np.concatenate([values[start[o] : stop[o]] for o in part])
                    at = np.minimum(np.searchsorted(mine, theirs), len(mine) - 1)
                    shared = np.add.reduceat(mine[at] == theirs, np.r_[0, np.cumsum(sizes)[:-1]], dtype=np.int64)
                    part = part[100 * shared >= percent * (len(mine) + sizes - shared)]
                    found[x] += copies[part].sum()
                    found[part] += copies[x]
                    for o in part[root[part] != root[x]]:
                        if root[o] != root[x]:
                            root[root == root[o]] = root[x]
                            links.append((min(m.sid[x], m.sid[o]), max(m.sid[x], m.sid[o])))
        a, b = zip(*links) if links else ((), ())
        some = found > 0
        none = [None] * int(some.sum())
        return pa.RecordBatch.from_arrays([pa.array([*a, *m.sid[some]], pa.int64()), pa.array([*b, *none], pa.int64()), pa.array([*[None] * len(a), *found[some]], pa.int64())], ["a", "b", "n"])

    return _by_block(joined, 1 << 22, lambda b: len(b.column(9).flatten()))


def _sets(k: int, wanted, holders):
    """Shingles of wanted sets, taken from rows whose doc_id stands for one (or is null); other texts are not cut."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, seen, bits, docs = WordHasher(), set(), wanted.value, holders.value
        for b in batches:
            sids, sets = [], []
            doc = b.column(1).fill_null(0).to_numpy() % (len(docs) * 8)
            held = pa.array((docs[doc >> 3] >> (doc & 7).astype(np.uint8) & 1).astype(bool) | b.column(1).is_null().to_numpy(zero_copy_only=False))
            for text in each_text(b.column(0).filter(held)):
                s = shingle_set(hasher, text, k)
                if not len(s) or (sid := _sid(s)) in seen:
                    continue
                seen.add(sid)
                at = sid % (len(bits) * 8)
                if bits[at >> 3] >> (at & 7) & 1:
                    sids.append(sid)
                    sets.append(s.view(np.int64))
            if sids:
                flat = pa.ListArray.from_arrays(np.cumsum([0, *map(len, sets)]).astype(np.int32), pa.array(np.concatenate(sets)))
                yield pa.RecordBatch.from_arrays([pa.array(sids, pa.int64()), flat], ["sid", "shingles"])

    return run


def _bitmap(ids: DataFrame, size: int) -> np.ndarray:
    """A bitmap of fixed size over ids: tasks OR their own, the driver ORs one per task."""

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(size * 8, dtype=bool)
        for b in batches:
            bits[b.column(0).to_numpy() % (size * 8)] = True
        if bits.any():
            yield pa.RecordBatch.from_arrays([pa.array([np.packbits(bits, bitorder="little").tobytes()], pa.binary())], ["bits"])

    total = np.zeros(size, dtype=np.uint8)
    for row in ids.coalesce(8).mapInArrow(own, "bits binary").collect():
        total |= np.frombuffer(row.bits, dtype=np.uint8)
    return total


def ngram_groups(docs: DataFrame, words: int = 5, percent: int = 80, groups: int = 64, counters: int = 1 << 20, tile: int = 1024, nearest: int | None = None, filter_bytes: int = 1 << 19) -> DataFrame:
    """Per row of docs(doc_id, text): doc_id, n_shingles, component_id, n_links (other rows that its text links with).

    Two texts link when 100 * shared >= percent * union over their sets of `words`-word shingles.
    component_id is the smallest doc_id reachable by links, itself included.  `nearest` is accepted from older
    callers and changes nothing: no partner is left out any more.
    """
    spark = docs.sparkSession
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    profile = staged(text.mapInArrow(_profile(words, groups, counters), "kind int, doc_id long, n long, sid long, vec binary"), "profile")
    rows = profile.where("kind = 0")
    rarity = np.zeros(counters, dtype=np.uint32)
    step = counters // CHUNKS
    for r in profile.where("kind = 1").groupBy("doc_id").applyInPandas(_summed, "chunk long, vec binary").collect():
        rarity[r.chunk * step : (r.chunk + 1) * step] = np.frombuffer(r.vec, dtype=np.uint32)
    nodes = staged(rows.where("sid is not null").groupBy("sid").agg(F.min("doc_id").alias("doc_id"), F.max("n").alias("n"), F.max("vec").alias("vec"), F.count("*").alias("copies")), "nodes")

    counts = spark.sparkContext.broadcast(rarity)
    prefix = text.select("text").mapInArrow(_prefixes(words, percent, counts), "key long, sid long, core boolean")
    member = staged(prefix.repartition("key").sortWithinPartitions("key", "sid").mapInArrow(_blocks, "bkey long, sid long").distinct(), "blocks")
    tidied(spark)

    # A block of more than `tile` members goes to every pair of its tiles; pairs of one tile belong to that tile's own part.
    large = member.groupBy("bkey").agg(F.count("*").alias("c")).where(F.col("c") > tile)
    homes = member.groupBy("sid").agg(F.collect_list("bkey").alias("homes"))  # as many as a set has prefix shingles
    known = nodes.select("sid", "n", "vec", "copies").join(homes, "sid")
    m = member.join(F.broadcast(large), "bkey", "left").withColumn("tiles", F.ceil(F.coalesce("c", F.lit(1)) / tile)).join(known, "sid")
    m = m.withColumn("tile", F.pmod(F.xxhash64("sid"), "tiles")).select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1)).alias("u"))
    part = F.when(F.col("tiles") == 1, F.col("bkey")).otherwise(F.xxhash64("bkey", F.least("tile", "u"), F.greatest("tile", "u")))
    m = m.select(part.alias("part"), "sid", "n", "vec", "bkey", "tile", (F.col("tile") == F.col("u")).alias("same"), "homes")
    needed = staged(m.repartition("part").sortWithinPartitions("part").mapInArrow(_needed(percent, groups), "part long, sid long, bkey long, tile long, same boolean"), "needed")
    tidied(spark)

    ends = staged(needed.groupBy("sid").agg(F.collect_list(F.struct("part", "bkey", "tile", "same")).alias("at")), "ends")
    bits = spark.sparkContext.broadcast(_bitmap(ends.select("sid"), filter_bytes))
    ids = nodes.join(ends, "sid", "left_semi").select("doc_id").where("doc_id IS NOT NULL")
    holders = spark.sparkContext.broadcast(_bitmap(ids, filter_bytes))
    sets = text.select("text", "doc_id").mapInArrow(_sets(words, bits, holders), "sid long, shingles array<bigint>").groupBy("sid").agg(F.first("shingles").alias("shingles"))
    m = sets.join(ends.join(known, "sid"), "sid").select(F.explode("at").alias("spot"), "*")
    m = m.select("spot.part", "sid", "n", "vec", "spot.bkey", "spot.tile", "spot.same", "homes", "copies", "shingles")
    found = staged(m.repartition("part").sortWithinPartitions("part").mapInArrow(_verified(percent, groups), "a long, b long, n long"), "found")
    dropped(member, needed, ends)
    tidied(spark)
    label = staged(connected_components(found.where("b IS NOT NULL").select("a", "b")), "labels")

    degree = found.where("b IS NULL").groupBy(F.col("a").alias("sid")).agg(F.sum("n").alias("others"))
    named = nodes.select("sid", "doc_id", "copies").join(label.withColumnsRenamed({"id": "sid"}), "sid", "left").select("sid", "doc_id", "copies", F.coalesce("label", "sid").alias("label"))
    lowest = named.groupBy("label").agg(F.min("doc_id").alias("component_id"))
    mapped = named.join(lowest, "label").join(degree, "sid", "left").select("sid", "component_id", (F.col("copies") - 1 + F.coalesce("others", F.lit(0))).alias("n_links"))
    out = rows.select("doc_id", F.col("n").alias("n_shingles"), "sid").join(mapped, "sid", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))
