"""Byte-level BPE by prefix dynamic programming.

For every byte prefix of a piece exactly one token can be the last one of that prefix's encoding; the table
of those last tokens is built left to right and the encoding is read off it backwards.  A token may follow
another when merging the bytes of the two alone gives back exactly these two.  Because a prefix's entry never
depends on later bytes, appending keeps all earlier entries, and an edit recomputes from its first byte only.

Defined cases: a null text is the empty text, with no ids; no special tokens; repeated rows are encoded each;
any text round-trips, as every byte is a token; further columns are ignored; empty in, empty out.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .words import each_text


class PrefixBPE:
    """Encoder and decoder over mergeable ranks (bytes -> id); immutable but for its memos."""

    memo_bound = 200_000

    def __init__(self, ranks: dict[bytes, int], pattern: str | None = None):
        self.ranks, self.bytes_of = ranks, {i: t for t, i in ranks.items()}
        self.longest = max(map(len, ranks), default=1)
        self.split = regex.compile(pattern).findall if pattern else lambda text: [text] if text else []
        self._joins: dict[tuple[int, int], bool] = {}
        self._alone: dict[int, bool] = {}
        self._pieces: dict[str, bytes] = {}

    def _merged(self, data: bytes) -> list[int]:
        """Plain lowest-rank merging; used on two tokens' bytes only."""
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > 1:
            best, at = min((self.ranks.get(parts[i] + parts[i + 1], 1 << 62), i) for i in range(len(parts) - 1))
            if best == 1 << 62:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return [self.ranks[p] for p in parts]

    def reachable(self, token: int) -> bool:
        if token not in self._alone:
            self._alone[token] = self._merged(self.bytes_of[token]) == [token]
        return self._alone[token]

    def may_follow(self, left: int, right: int) -> bool:
        known = self._joins.get((left, right))
        if known is None:
            if len(self._joins) > self.memo_bound:
                self._joins.clear()
            known = self._joins[left, right] = self._merged(self.bytes_of[left] + self.bytes_of[right]) == [left, right]
        return known

    def extend(self, data: bytes, last: list[int], start: int) -> None:
        """Fill last[i] (the last token of data[:i]) for i in start+1..len(data); last[0] is -1."""
        del last[start + 1 :]
        for end in range(start + 1, len(data) + 1):
            for begin in range(max(0, end - self.longest), end):
                token = self.ranks.get(data[begin:end])
                if token is None:
                    continue
                if self.reachable(token) if begin == 0 else self.reachable(token) and self.may_follow(last[begin], token):
                    last.append(token)
                    break

    def read(self, last: list[int]) -> list[int]:
        ids, end = [], len(last) - 1
        while end > 0:
            ids.append(last[end])
            end -= len(self.bytes_of[last[end]])
        return ids[::-1]

    def encode_bytes(self, data: bytes) -> list[int]:
        whole = self.ranks.get(data)
        if whole is not None and self.reachable(whole):
            return [whole]
        last = [-1]
        self.extend(data, last, 0)
        return self.read(last)

    def packed(self, text: str) -> list[bytes]:
        """Each piece's ids as little-endian 32-bit integers."""
        known, out = self._pieces, []
        if len(known) > self.memo_bound:
            known.clear()
        for piece in self.split(text):
            ids = known.get(piece)
            if ids is None:
                found = self.encode_bytes(piece.encode("utf-8"))
                ids = struct.pack(f"<{len(found)}I", *found)
                if len(piece) <= 64:
                    known[piece] = ids
            out.append(ids)
        return out

    def encode(self, text: str) -> list[int]:
        data = b"".join(self.packed(text))
        return list(struct.unpack(f"<{len(data) // 4}I", data))

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


class EditableEncoding:
    """The encoding of one piece of bytes kept through appends and edits; work starts at the first changed byte."""

    def __init__(self, bpe: PrefixBPE, data: bytes = b""):
        self.bpe, self.data, self.last = bpe, b"", [-1]
        self.append(data)

    def append(self, more: bytes) -> None:
        start, self.data = len(self.data), self.data + more
        self.bpe.extend(self.data, self.last, start)

    def replace(self, begin: int, end: int, by: bytes) -> int:
        """Replace data[begin:end]; returns how many bytes' entries were computed again."""
        old, tail = self.last, len(self.data) - end
        self.data = self.data[:begin] + by + self.data[end:]
        last, shift = old[: begin + 1], begin + len(by) - end
        settled, at = 0, begin
        while at < len(self.data):
            self.bpe.extend(self.data[: at + 1], last, at)
            at += 1
            same = at > begin + len(by) and last[at] == old[at - shift]
            settled = settled + 1 if same else 0
            # Once as many entries as the longest token agree beyond the edit, all later ones must.
            if settled >= self.bpe.longest:
                last.extend(old[at - shift + 1 :])
                break
        self.last = last
        assert len(self.last) == len(self.data) + 1 and tail >= 0
        return at - begin

    def ids(self) -> list[int]:
        return self.bpe.read(self.last)


def parse_ranks(lines: bytes) -> dict[bytes, int]:
    return {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines.splitlines() if x)}


_LOADED: dict[tuple[str, str], PrefixBPE] = {}


def _loaded(path: str, pattern: str) -> PrefixBPE:
    """One encoder a worker: its memos serve all tasks there."""
    if (path, pattern) not in _LOADED:
        with open(path, "rb") as f:
            _LOADED[path, pattern] = PrefixBPE(parse_ranks(f.read()), pattern)
    return _LOADED[path, pattern]


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str, with_ids: bool = False) -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256, decoded_sha256 (and ids, if asked for).

    The vocabulary is a file of fixed size on every node; it is read once per worker.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = _loaded(ranks_path, pattern)
        for b in batches:
            n, enc, dec, kept = [], [], [], bytearray()
            for text in each_text(b.column(1)):
                data = b"".join(bpe.packed(text)) if text else b""
                ids = struct.unpack(f"<{len(data) // 4}I", data)
                n.append(len(ids))
                enc.append(hashlib.sha256(data).hexdigest())
                dec.append(hashlib.sha256(bpe.decode(ids)).hexdigest())
                if with_ids:
                    kept += data
            arrays = [b.column(0), pa.array(n, pa.int64()), pa.array(enc, pa.string()), pa.array(dec, pa.string())]
            if with_ids:
                ends = np.cumsum([0, *n])
                if ends[-1] > np.iinfo(np.int32).max:
                    raise OverflowError("more ids in a batch than a list column holds; lower spark.sql.execution.arrow.maxRecordsPerBatch")
                arrays.append(pa.ListArray.from_arrays(ends.astype(np.int32), pa.array(np.frombuffer(kept, dtype="<i4"))))
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids)
