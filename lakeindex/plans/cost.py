"""Bytes-weighted costs of scans, shuffles and sorts, with indexes that exist or only might."""

from __future__ import annotations

import datetime as dt
import math
import re
from collections.abc import Iterable
from dataclasses import dataclass
from typing import Any

#: Weight of a byte scanned, shuffled (written, sent and read) and sorted.
SCAN, SHUFFLE, SORT = 1.0, 3.0, 0.3
_BYTES = {"boolean": 1, "tinyint": 1, "smallint": 2, "int": 4, "date": 4, "float": 4, "bigint": 8, "double": 8, "timestamp": 8, "timestamp_ntz": 8, "string": 20, "binary": 40}


def width(columns: Iterable[str], types: dict[str, str]) -> float:
    """The share of a row's bytes that some columns take."""
    total = sum(_BYTES.get(t, 64) for t in types.values()) or 1
    return sum(_BYTES.get(types[c], 64) for c in columns if c in types) / total


_MICROS = {"timestamp", "timestamp_ntz"}
_LITERAL = re.compile(r"(?:TIMESTAMP_NTZ|TIMESTAMP|DATE) '([^']+)'$|(-?[0-9.]+(?:E-?[0-9]+)?)(?:L|D|S|Y|F|BD)?$")


def number_of(sql: str, kind: str) -> float | None:
    """A literal as footers hold a column of this type: a number, days, or microseconds."""
    m = _LITERAL.match(sql)
    if m is None:
        return None
    if m[2] is not None:
        return float(m[2])
    try:
        at = dt.datetime.fromisoformat(m[1])
    except ValueError:
        return None
    since = at.replace(tzinfo=None) - dt.datetime(1970, 1, 1)
    return since / dt.timedelta(microseconds=1) if kind in _MICROS else float(since.days)


def _wanted(leaf: Any, column: str) -> list[tuple[float, float]]:
    """The intervals of a column outside which no row matches: one a condition."""
    out, kind = [], leaf.types.get(column, "")
    for c in leaf.where:
        if "is" in c and leaf.names.get(c["is"][0]) == column:
            found = [number_of(v, kind) for v in c["is"][1]]
            if found and None not in found:
                out.append((min(found), max(found)))  # type: ignore[type-var]
        elif "cmp" in c and leaf.names.get(c["cmp"][0]) == column:
            x = number_of(c["cmp"][2], kind)
            if x is not None and c["cmp"][1] in ("=", "<", "<=", ">", ">="):
                out.append((x if c["cmp"][1] in ("=", ">", ">=") else -math.inf, x if c["cmp"][1] in ("=", "<", "<=") else math.inf))
    return out


def selectivity(choice: Any, leaf: Any) -> float:
    """The share of an index's bytes that conditions on its keys leave to read.

    By the bounds of its files: a file that no row of can match is not read, and one sorted by its first key only as far
    as the conditions overlap its span. Equalities name the buckets to read. Where nothing is known, all is read.
    """
    config, data = choice.entry.config, choice.entry.data
    share = 1.0
    if config.kind == "covering":
        for c in leaf.where:
            if "is" in c and leaf.names.get(c["is"][0]) == config.indexed[0] and len(config.indexed) == 1:
                share = min(share, len(c["is"][1]) / config.buckets)
    wanted = {k: w for k in config.indexed if (w := _wanted(leaf, k))}
    total = sum(f.size for f in data)
    if not wanted or not total:
        return share
    read = 0.0
    for f in data:
        part = 1.0
        for k, lo, hi in f.bounds:
            for a, z in wanted.get(k, ()):
                if z < lo or a > hi:
                    part = 0.0
                elif config.sort and k == config.indexed[0] and config.kind != "zorder" and hi > lo:
                    part = min(part, (min(z, hi) - max(a, lo)) / (hi - lo))
        read += f.size * part
    return min(share, read / total)


def bytes_of(choice: Any, leaf: Any, filtered: bool) -> float:
    """Weighted bytes of reading an index for a leaf, with what its source's changes add."""
    config = choice.entry.config
    types = {k: v for k, v in leaf.types.items() if k in {*config.indexed, *config.included}}
    base = choice.entry.bytes * width(leaf.required, types) * (selectivity(choice, leaf) if filtered else 1.0)
    return SCAN * base + sum(f.size for f in choice.delta.appended) * width(leaf.required, leaf.types)


@dataclass
class CostVector:
    scan: float = 0.0
    shuffle: float = 0.0
    sort: float = 0.0

    @property
    def total(self) -> float:
        return SCAN * self.scan + SHUFFLE * self.shuffle + SORT * self.sort


def cost(nodes: list[dict], found: list[Any], choices: dict[int, Any], joins: list[Any]) -> CostVector:
    """The cost of a described plan under a choice of indexes: reads, and shuffles and sorts of joins and groups that no index spares."""
    out = CostVector()
    size: dict[int, float] = {}
    for leaf in found:
        c = choices.get(leaf.i)
        raw = sum(f[1] for f in leaf.files) * width(leaf.required, leaf.types)
        size[leaf.top] = raw  # what goes up is the same rows, wherever they were read
        if c is None:
            out.scan += raw
        elif c.role == "seek":
            out.scan += raw * len(c.files or ()) / max(1, len(leaf.files))
        else:
            out.scan += bytes_of(c, leaf, True)
    free = {j[0] for j in joins}
    grouped = {nodes[c.leaf.top]["up"] for c in choices.values() if c.role == "aggregate"}
    for n in reversed(nodes):
        if n["i"] in size:
            continue
        below = sum(size.get(m["i"], 0.0) for m in nodes if m["up"] == n["i"])
        size[n["i"]] = below
        if n["cls"] in ("Join", "Aggregate", "Window") and n["i"] not in free | grouped:
            out.shuffle += below
            out.sort += below
    return out
