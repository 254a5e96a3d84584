"""Personal data replaced by format-preserving pseudonyms: keyed Feistel permutations within each format."""

from __future__ import annotations

import datetime as dt
import hashlib
import re
from collections import Counter
from collections.abc import Callable, Iterator
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROUNDS = 10
_FIRST = dt.date(1900, 1, 1).toordinal()
_DAYS = dt.date(2099, 12, 31).toordinal() - _FIRST + 1
_DIGITS, _LOWER, _UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"

#: What may be personal: tried in this order at each place. Validity is checked afterwards. Every repeat is bounded, so
#: that a place costs the same in a text without spaces as in any other.
PATTERN = re.compile(
    r"(?P<email>(?:(?<![A-Za-z0-9._%+-])[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}|(?<![\w.%+-])[^\W_][\w.%+-]{0,63})@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,24}(?![A-Za-z0-9]))"
    r"|(?P<ip>(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?!\.?\d))"
    r"|(?P<iban>(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9]))"
    r"|(?P<iso>(?<![\d-])\d{4}-\d{2}-\d{2}(?![\d-]))"
    r"|(?P<day>(?<![\d/.])\d{1,2}(?P<sep>[/.])\d{1,2}(?P=sep)\d{4}(?![\d/]))"
    r"|(?P<card>(?<![\d-])\d(?:[ -]?\d){12,18}(?![\d-]))"
    r"|(?P<ssn>(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-]))"
    r"|(?P<phone>(?<![\w+.-])\+[1-9]\d{0,2}(?:[ .-]?\(\d{1,4}\)[ .-]?|[ .-])\d{2,4}(?P<gap>[ .-])\d{2,4}(?:(?P=gap)\d{2,4}){0,2}(?![\d-]|\.\d)"
    r"|(?<![\w+.-])\+[1-9]\d{7,14}(?!\d)"
    r"|(?<![\w+.-])\([2-9]\d{2}\)[ -]?[2-9]\d{2}[ .-]\d{4}(?![\d-]|\.\d)"
    r"|(?<![\w+.-])[2-9]\d{2}(?P<dash>[.-])[2-9]\d{2}(?P=dash)\d{4}(?![\d-]|\.\d))"
)
#: What stands before four dotted numbers that are a version and no address.
_VERSION = re.compile(r"(?:^|[^A-Za-z])(?:v|ver|version|release|rel|build|firmware|section|chapter)[.:]?\s*$", re.I)
_NAMES = {"iso": "date", "day": "date"}
_MAYBE = re.compile(r"[0-9@]")
KINDS = ("email", "ip", "iban", "date", "card", "ssn", "phone")
_KINDS = ("email", "ip", "iban", "iso", "day", "card", "ssn", "phone")


def _group(x: dt.date) -> int:
    return 2 * (0 if x.day < 10 else 1 if x.day <= 12 else 2) + (x.month >= 10)


@cache
def _calendar() -> tuple[dict[int, int], list[list[int]]]:
    """All dates by the lengths of their parts, and each one's place in its list."""
    days: list[list[int]] = [[] for _ in range(6)]
    at = {}
    for n in range(_FIRST, _FIRST + _DAYS):
        one = days[_group(dt.date.fromordinal(n))]
        at[n] = len(one)
        one.append(n)
    return at, days


def luhn(digits: str) -> int:
    """The check digit that makes these digits and it a valid number."""
    total = 0
    for i, d in enumerate(reversed(digits)):
        x = int(d) * (2 if i % 2 == 0 else 1)
        total += x - 9 if x > 9 else x
    return -total % 10


def _mod97(text: str) -> int:
    return int("".join(str(int(c, 36)) for c in text)) % 97


class Pseudonyms:
    """Keyed permutations of formats. The same value has the same pseudonym wherever it stands; the key undoes them."""

    def __init__(self, key: bytes, inverse: bool = False) -> None:
        self.key, self.inverse = hashlib.blake2b(key, digest_size=32).digest(), inverse
        self.known: dict[tuple[str, str], str | None] = {}

    def _round(self, tweak: str, size: int, n: int, half: int, bits: int) -> int:
        said = f"{tweak}|{size}|{n}|{half}".encode()
        return int.from_bytes(hashlib.blake2b(said, key=self.key, digest_size=8 * (bits // 64 + 1)).digest(), "big") & (1 << bits) - 1

    def permute(self, x: int, size: int, tweak: str) -> int:
        """A permutation of 0 .. size - 1: a balanced Feistel network on the least even number of bits, walked until it lands inside."""
        bits = max(2, (size - 1).bit_length())
        half = (bits + 1) // 2
        rounds = range(ROUNDS - 1, -1, -1) if self.inverse else range(ROUNDS)
        while True:
            a, b = x >> half, x & (1 << half) - 1
            for n in rounds:
                if self.inverse:
                    a, b = b ^ self._round(tweak, size, n, a, half), a
                else:
                    a, b = b, a ^ self._round(tweak, size, n, b, half)
            x = a << half | b
            if x < size:
                return x

    def _walk(self, x: int, size: int, tweak: str, ok: Callable[[int], bool]) -> int:
        x = self.permute(x, size, tweak)
        while not ok(x):
            x = self.permute(x, size, tweak)
        return x

    def _digits(self, digits: str, tweak: str) -> str:
        return str(self.permute(int(digits), 10 ** len(digits), tweak)).zfill(len(digits))

    def email(self, s: str) -> str | None:
        local, domain = s.rsplit("@", 1)
        sets = [next((a for a in (_DIGITS, _LOWER, _UPPER) if c in a), c) for c in local]
        x, size = 0, 1
        for c, a in zip(local, sets, strict=True):
            x, size = x * len(a) + a.index(c), size * len(a)
        x = self.permute(x, size, "email" + domain.lower()) if size > 1 else x
        out = []
        for a in reversed(sets):
            x, k = divmod(x, len(a))
            out.append(a[k])
        return "".join(reversed(out)) + "@" + domain

    def ip(self, s: str) -> str | None:
        parts = s.split(".")
        if any(int(p) > 255 or (len(p) > 1 and p[0] == "0") for p in parts):
            return None
        x = self.permute(int.from_bytes(bytes(map(int, parts)), "big"), 1 << 32, "ip")
        return ".".join(map(str, x.to_bytes(4, "big")))

    def iban(self, s: str) -> str | None:
        flat = s.replace(" ", "")
        if not 15 <= len(flat) <= 34 or _mod97(flat[4:] + flat[:4]) != 1:
            return None
        body = flat[4:]
        digits = "".join(c for c in body if c.isdigit())
        new = iter(self._digits(digits, "iban" + flat[:2]) if digits else "")
        body = "".join(next(new) if c.isdigit() else c for c in body)
        return _refill(s, flat[:2] + f"{98 - _mod97(body + flat[:2] + '00'):02d}" + body)

    def _date(self, x: dt.date) -> dt.date:
        """The pseudonym of a date, the same however it is spelled.

        Dates are permuted among those whose day and month have as many digits as its own, and whose day is beyond 12
        if its own is: so every spelling keeps its length and its reading.
        """
        group = _group(x)
        at, days = _calendar()
        return dt.date.fromordinal(days[group][self.permute(at[x.toordinal()], len(days[group]), f"date{group}")])

    def iso(self, s: str) -> str | None:
        try:
            x = dt.date.fromisoformat(s)
        except ValueError:
            return None
        return self._date(x).isoformat() if 0 <= x.toordinal() - _FIRST < _DAYS else None

    def day(self, s: str) -> str | None:
        sep = "/" if "/" in s else "."
        a, b, year = s.split(sep)
        for day, month, day_first in ((a, b, True), (b, a, False)):
            try:
                x = dt.date(int(year), int(month), int(day))
            except ValueError:
                continue
            if not 0 <= x.toordinal() - _FIRST < _DAYS:
                return None
            new = self._date(x)
            parts = (new.day, new.month) if day_first else (new.month, new.day)
            return sep.join([*(f"{p:0{len(o)}d}" for p, o in zip(parts, (a, b), strict=True)), f"{new.year:04d}"])
        return None

    def card(self, s: str) -> str | None:
        flat = re.sub("[ -]", "", s)
        if luhn(flat[:-1]) != int(flat[-1]) or len(set(flat)) == 1:
            return None
        body = self._digits(flat[:-1], "card")
        return _refill(s, body + str(luhn(body)))

    def ssn(self, s: str) -> str | None:
        good = lambda d: d[:3] not in ("000", "666") and d[0] != "9" and d[3:5] != "00" and d[5:] != "0000"
        flat = s.replace("-", "")
        return _refill(s, str(self._walk(int(flat), 10**9, "ssn", lambda x: good(str(x).zfill(9)))).zfill(9)) if good(flat) else None

    def phone(self, s: str) -> str | None:
        """International numbers of 8 to 15 digits behind their country code, or national ones of the North American plan."""
        lead = re.match(r"\+\d{1,3}", s)
        if lead:
            flat = re.sub(r"\D", "", s)
            rest = re.sub(r"\D", "", s[lead.end() :])
            return s[: lead.end()] + _refill(s[lead.end() :], self._digits(rest, "phone" + lead[0])) if 8 <= len(flat) <= 15 else None
        good = lambda x: x[0] in "23456789" and x[3] in "23456789"
        x = self._walk(int(re.sub(r"\D", "", s)), 10**10, "phone", lambda x: good(str(x).zfill(10)))
        return _refill(s, str(x).zfill(10))

    def of(self, kind: str, value: str) -> str | None:
        """The pseudonym, or None where the value is not valid in its format."""
        if (kind, value) not in self.known:
            if len(self.known) > 200_000:
                self.known.clear()
            self.known[kind, value] = getattr(self, kind)(value)
        return self.known[kind, value]

    def rewrite(self, text: str) -> tuple[str, Counter]:
        """The text with each valid value replaced, and how many of each kind there were."""
        found: Counter = Counter()
        if not _MAYBE.search(text):
            return text, found

        def swap(m: re.Match) -> str:
            kind = next(k for k in _KINDS if m[k] is not None)
            if kind == "ip" and _VERSION.search(text[max(0, m.start() - 12) : m.start()]):
                return m[0]
            new = self.of(kind, m[0])
            if new is None:
                return m[0]
            found[_NAMES.get(kind, kind)] += 1
            return new

        return PATTERN.sub(swap, text), found


def _refill(shape: str, chars: str) -> str:
    """These letters and digits in place of the old ones, separators kept."""
    new = iter(chars)
    return "".join(next(new) if c.isalnum() else c for c in shape)


def _rewriter(key: bytes, inverse: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = Pseudonyms(key, inverse)
        for batch in batches:
            for s in range(0, batch.num_rows, 500):
                part = batch.slice(s, 500)
                done = [(None, Counter()) if t is None else names.rewrite(t) for t in part.column(1).to_pylist()]
                kinds = [",".join(f"{k}:{c[k]}" for k in KINDS if c[k]) for _, c in done]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([t for t, _ in done], pa.string()), pa.array([sum(c.values()) for _, c in done], pa.int64()), pa.array(kinds, pa.string())], ["doc_id", "text", "n_found", "kinds"])

    return rewrite


def pseudonymize(docs: DataFrame, key: bytes, inverse: bool = False) -> DataFrame:
    """``doc_id, text, n_found, kinds`` of each document (``doc_id``, ``text``; other columns are ignored).

    Replaced within their formats: e-mail addresses (the local part, letter for letter and digit for digit), IPv4
    addresses, IBANs and card numbers (with new check digits), ISO and numeric dates from 1900 to 2099 (day first where
    both readings hold; a date has one pseudonym in all spellings), social security numbers, and telephone numbers that
    have a country code and 8 to 15 digits or are whole numbers of the North American plan. Values that fail their check are
    left alone, and so is everything else: decimal numbers, counts, versions, local numbers of seven digits. Each format is
    permuted under ``key``, so equal values get equal pseudonyms in every document and different ones different
    pseudonyms; ``inverse`` brings the values back. A null text stays null. Rows are rewritten where they are: nothing
    is shuffled, and whole texts are searched.
    """
    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return named.mapInArrow(_rewriter(key, inverse), "doc_id long, text string, n_found long, kinds string")
