"""Expressions behind the index kinds: bloom positions, bit interleaving, file-level conditions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def bloom_size(items: int, fpp: float) -> tuple[int, int]:
    """(bits, hashes) of a filter: bits a power of two of at least 1024."""
    bits = max(1024, -items * math.log(fpp) / math.log(2) ** 2)
    bits = 1 << math.ceil(math.log2(bits))
    return bits, max(1, round(bits / max(1, items) * math.log(2))) if items else 1


def bloom_positions(c: Column, bits: int, hashes: int) -> Column:
    """The places of a value in a filter."""
    return F.array(*[F.pmod(F.xxhash64(c, F.lit(i)), F.lit(bits)) for i in range(min(hashes, 8))])


def interleave(columns: list[Column], bits: int) -> Column:
    """Z-order of small non-negative integers: their bits in turn, highest first."""
    out = F.lit(0).cast("long")
    for b in range(bits):
        for k, c in enumerate(columns):
            bit = F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long"))
            out = out.bitwiseOR(F.shiftleft(bit, b * len(columns) + (len(columns) - 1 - k)))
    return out


def tokens(c: Column) -> Column:
    """The distinct lower-case words of a text."""
    return F.array_distinct(F.filter(F.split(F.lower(c), r"[^\p{L}\p{N}]+"), lambda t: t != ""))


def can_match(column: str, op: str, value: str) -> str:
    """SQL that tells, from a file's ``min_`` and ``max_``, whether a row with ``column op value`` may be in it."""
    lo, hi = f"`min_{column}`", f"`max_{column}`"
    return {"=": f"({lo} <= {value} AND {hi} >= {value})", ">": f"{hi} > {value}", ">=": f"{hi} >= {value}", "<": f"{lo} < {value}", "<=": f"{lo} <= {value}"}[op]
