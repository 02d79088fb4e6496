"""Format-preserving pseudonyms of personal data.

Values are found by one expression, validated (check digits, octet and calendar ranges, numbering plans) and
replaced by a keyed permutation of their own domain: a Feistel network over the smallest even number of bits
that holds the domain, walked until it lands inside.  A permutation is one to one, so equal values get equal
pseudonyms in all documents and different ones never meet.  Separators, letter case and check digits stay valid.

Defined cases: null stays null, texts without values stay as they are; a value that fails validation is left;
of overlapping matches the leftmost counts, and at one place the first kind in KINDS; repeated rows are treated
each; further columns are ignored; empty in, empty out.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from datetime import date, timedelta

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The kinds of value and their written forms.
KINDS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}",
    "secret": r"(?<=password=)[0-9a-f]{8,64}\b",
    "iban": r"\b[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b",
    "date": r"(?<![\d./-])(?:\d{4}-\d{2}-\d{2}|\d{4}/\d{2}/\d{2}|\d{2}\.\d{2}\.\d{4}|\d{2}/\d{2}/\d{4})(?![\d/-]|\.\d)",
    "ipv4": r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d]|\.\d)",
    "ssn": r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])",
    "phone": r"(?<![\w.])(?:\+?1[ .-]?)?(?:\(\d{3}\) ?|\d{3}[ .-])\d{3}[ .-]\d{4}(?![\w])",
    "card": r"(?<![\w.-])\d(?:[ -]?\d){12,18}(?![\w-]|\.\d)",
}
FIND = re.compile("|".join(f"(?P<{k}>{p})" for k, p in KINDS.items()))
WORTH = re.compile(r"[@0-9]")
ROUNDS = 8
DAY_ONE, LAST_DAY = date(1900, 1, 1), date(2099, 12, 31)


def luhn(digits: str) -> int:
    """The sum modulo ten; 0 for a valid number."""
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 if d > 9 else d
    return total % 10


class Feistel:
    """A keyed permutation of range(size)."""

    def __init__(self, key: bytes, kind: str, size: int):
        self.size, self.half = size, max(1, ((size - 1).bit_length() + 1) // 2)
        self.mask = (1 << self.half) - 1
        self.wide = (self.half + 7) // 8
        self.base = hashlib.blake2b(f"{kind}|{size}".encode(), key=key, digest_size=32).digest()

    def _round(self, i: int, x: int) -> int:
        d = hashlib.blake2b(bytes([i]) + x.to_bytes(self.wide, "big"), key=self.base, digest_size=min(64, self.wide)).digest()
        return int.from_bytes(d, "big") & self.mask

    def _walk(self, x: int, back: bool) -> int:
        while True:
            a, b = x >> self.half, x & self.mask
            for i in reversed(range(ROUNDS)) if back else range(ROUNDS):
                a, b = (b ^ self._round(i, a), a) if back else (b, a ^ self._round(i, b))
            x = a << self.half | b
            if x < self.size:
                return x

    def seal(self, x: int) -> int:
        return self._walk(x, False)

    def open(self, x: int) -> int:
        return self._walk(x, True)


def _refill(form: str, chars: str, by: str) -> str:
    """by's characters at the places of form that hold one of chars."""
    it = iter(by)
    return "".join(next(it) if c in chars else c for c in form)


class Pseudonymiser:
    memo_bound = 200_000

    def __init__(self, key: bytes):
        self.key, self.nets, self.memo = hashlib.blake2b(key, digest_size=32).digest(), {}, {}

    def permuted(self, kind: str, size: int, x: int) -> int:
        net = self.nets.get((kind, size))
        if net is None:
            net = self.nets[kind, size] = Feistel(self.key, kind, size)
        return net.seal(x)

    def digits(self, kind: str, value: str) -> str:
        return f"{self.permuted(kind, 10 ** len(value), int(value)):0{len(value)}d}"

    def email(self, v: str) -> str:
        local, host = v.rsplit("@", 1)
        low, form = local.lower(), local
        for kind, chars in (("letters", "abcdefghijklmnopqrstuvwxyz"), ("digits", "0123456789")):
            found = [chars.index(c) for c in low if c in chars]
            if found:
                x = 0
                for c in found:
                    x = x * len(chars) + c
                x, by = self.permuted(f"email-{kind}", len(chars) ** len(found), x), ""
                for _ in found:
                    x, d = divmod(x, len(chars))
                    by = chars[d] + by
                form = "".join((c.upper() if o.isupper() else c) for c, o in zip(_refill(form.lower(), chars, by), local))
        return f"{form}@{host}"

    def secret(self, v: str) -> str:
        return f"{self.permuted('secret', 16 ** len(v), int(v, 16)):0{len(v)}x}"

    def iban(self, v: str) -> str | None:
        flat = v.replace(" ", "")
        number = lambda s: int("".join(str(int(c, 36)) for c in s))
        if not 15 <= len(flat) <= 34 or number(flat[4:] + flat[:4]) % 97 != 1:
            return None
        digits = [c for c in flat[4:] if c.isdigit()]
        body = _refill(flat[4:], "0123456789", self.digits("iban", "".join(digits)) if digits else "")
        check = 98 - number(body + flat[:2] + "00") % 97
        it = iter(flat[:2] + f"{check:02d}" + body)
        return "".join(" " if c == " " else next(it) for c in v)

    def date(self, v: str) -> str | None:
        a, b, c = re.split(r"[-/.]", v)
        year_first = len(a) == 4
        y, m, d = (a, b, c) if year_first else (c, a, b) if "/" in v else (c, b, a)
        try:
            day = date(int(y), int(m), int(d))
        except ValueError:
            return None
        if not DAY_ONE <= day <= LAST_DAY:
            return None
        new = DAY_ONE + timedelta(self.permuted("date", (LAST_DAY - DAY_ONE).days + 1, (day - DAY_ONE).days))
        y, m, d = f"{new.year:04d}", f"{new.month:02d}", f"{new.day:02d}"
        return _refill(v, "0123456789", y + m + d if year_first else m + d + y if "/" in v else d + m + y)

    def ipv4(self, v: str) -> str | None:
        parts = [int(p) for p in v.split(".")]
        if max(parts) > 255 or any(len(p) > 1 and p[0] == "0" for p in v.split(".")):
            return None
        x = self.permuted("ipv4", 1 << 32, int.from_bytes(bytes(parts), "big"))
        return ".".join(map(str, x.to_bytes(4, "big")))

    def ssn(self, v: str) -> str | None:
        area, group, serial = v.split("-")
        if area in ("000", "666") or area >= "900" or group == "00" or serial == "0000":
            return None
        a = int(area) - 1 - (area > "666")
        x = self.permuted("ssn", 898 * 99 * 9999, (a * 99 + int(group) - 1) * 9999 + int(serial) - 1)
        x, s = divmod(x, 9999)
        a, g = divmod(x, 99)
        return f"{a + 1 + (a >= 665):03d}-{g + 1:02d}-{s + 1:04d}"

    def phone(self, v: str) -> str | None:
        d = re.sub(r"\D", "", v)
        lead, d = d[:-10], d[-10:]
        if d[0] in "01" or d[3] in "01":
            return None
        x = self.permuted("phone", 8 * 8 * 10**8, ((int(d[0]) - 2) * 8 + int(d[3]) - 2) * 10**8 + int(d[1:3] + d[4:]))
        x, rest = divmod(x, 10**8)
        a, b = divmod(x, 8)
        rest = f"{rest:08d}"
        return _refill(v, "0123456789", f"{lead}{a + 2}{rest[:2]}{b + 2}{rest[2:]}")

    def card(self, v: str) -> str | None:
        d = re.sub(r"\D", "", v)
        if luhn(d) or len(set(d)) == 1:
            return None
        body = d[0] + self.digits(f"card-{d[0]}", d[1:-1])
        return _refill(v, "0123456789", body + str(-luhn(body + "0") % 10))

    def text(self, text: str | None) -> tuple[str | None, list[tuple[str, str, str]]]:
        """The text with pseudonyms, and (kind, value, pseudonym) for each value in order."""
        if not text or not WORTH.search(text):
            return text, []
        if len(self.memo) > self.memo_bound:
            self.memo.clear()
        out, at, found = [], 0, []
        for m in FIND.finditer(text):
            kind, v = m.lastgroup, m.group()
            if (kind, v) not in self.memo:
                self.memo[kind, v] = getattr(self, kind)(v)
            new = self.memo[kind, v]
            if new is not None:
                out += [text[at : m.start()], new]
                at = m.end()
                found.append((kind, v, new))
        return ("".join([*out, text[at:]]) if out else text), found


def pseudonymised(docs: DataFrame, key: bytes) -> DataFrame:
    """Per row: doc_id, text (with pseudonyms), n_values, kinds (map kind -> count)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = Pseudonymiser(key)
        for b in batches:
            texts, counts, kinds = [], [], []
            for t in b.column(1).to_pylist():
                new, found = p.text(t)
                by: dict[str, int] = {}
                for kind, _, _ in found:
                    by[kind] = by.get(kind, 0) + 1
                texts.append(new)
                counts.append(len(found))
                kinds.append(sorted(by.items()))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string()), pa.array(counts, pa.int64()), pa.array(kinds, pa.map_(pa.string(), pa.int64()))], ["doc_id", "text", "n_values", "kinds"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, text string, n_values long, kinds map<string,long>")
