"""Configurations of indexes and session settings."""

from __future__ import annotations

import threading
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import asdict, dataclass, field
from typing import Any

from pyspark.sql import SparkSession

from lakeindex.errors import ConfigError

#: Session settings under ``lakeindex.`` and their defaults.
DEFAULTS = {
    "system.path": "",
    "namespace": "",
    "discoverable": "true",
    "hybrid.enabled": "true",
    "hybrid.max_append_ratio": "0.5",
    "hybrid.max_delete_ratio": "0.3",
    "seek.max_files": "100000",
    "hint": "",
}

#: Key column added beside timestamps, on which file readers can skip.
SHADOW = "__us_"
#: Id of the source file that a row came from.
ORIGIN = "__origin"


def setting(spark: SparkSession, key: str) -> str:
    return spark.conf.get(f"lakeindex.{key}", DEFAULTS[key])


_lock = threading.Lock()
_wanted: dict[tuple[int, str], tuple[str, list[Any]]] = {}


@contextmanager
def while_set(spark: SparkSession, key: str, value: Any) -> Iterator[None]:
    """A session setting meanwhile. Threads may overlap: the largest value holds, and the last one out puts back what the first one found."""
    at = id(spark._jsparkSession), key
    with _lock:
        before, values = _wanted.setdefault(at, (spark.conf.get(key), []))
        values.append(value)
        spark.conf.set(key, str(max(values)).lower())
    try:
        yield
    finally:
        with _lock:
            values.remove(value)
            if not values:
                del _wanted[at]
            spark.conf.set(key, str(max(values)).lower() if values else before)


@dataclass(frozen=True)
class IndexConfig:
    """What an index holds: key columns in order, payload columns, number of hash partitions, and options by kind.

    Kinds: covering, locator, bloom, minmax, zorder, sketch, inverted, view, range.
    """

    name: str
    indexed: tuple[str, ...] = ()
    included: tuple[str, ...] = ()
    buckets: int = 8
    lineage: bool = False
    sort: bool = True
    kind: str = "covering"
    namespace: str = ""
    options: dict[str, Any] = field(default_factory=dict, hash=False)

    def __post_init__(self) -> None:
        object.__setattr__(self, "indexed", tuple(self.indexed))
        object.__setattr__(self, "included", tuple(self.included))
        if not self.name or "/" in self.name:
            raise ConfigError(f"bad index name {self.name!r}")
        if self.buckets < 1:
            raise ConfigError("an index needs a bucket")
        if set(self.indexed) & set(self.included):
            raise ConfigError("a column is a key or payload, not both")
        if not self.indexed and self.kind in ("covering", "locator", "zorder", "range"):
            raise ConfigError(f"a {self.kind} index needs key columns")

    def check(self, schema: Any) -> None:
        """Raises where the columns are missing from a source schema or cannot be keys."""
        have = {f.name: f.dataType.typeName() for f in schema}
        for c in (*self.indexed, *self.included):
            if c not in have:
                raise ConfigError(f"no column {c!r} in the source")
        for c in self.indexed:
            if have[c] in ("map", "variant"):
                raise ConfigError(f"{c!r} is a {have[c]}, which cannot be hashed or sorted")

    def to_dict(self) -> dict[str, Any]:
        return asdict(self)

    @staticmethod
    def from_dict(d: dict[str, Any]) -> IndexConfig:
        return IndexConfig(**d)
