"""One record of an index's log: its contents, its lineage and its state."""

from __future__ import annotations

import json
from bisect import bisect_left
from collections.abc import Sequence
from dataclasses import asdict, dataclass, field, replace
from typing import Any

from lakeindex.config import IndexConfig
from lakeindex.oplog import states


@dataclass(frozen=True)
class FileEntry:
    """A source file: id, path, bytes, modification time."""

    file_id: int
    path: str
    size: int
    mtime: int


@dataclass(frozen=True)
class DataFile:
    """An index file: path, bytes, bucket (-1: none), generation, rows.

    ``origins`` are the least and the greatest id of the source files its rows came from (none without lineage): two
    numbers whatever their count, so that a record grows with the index files alone. ``bounds`` has the least and
    greatest value of the first key columns as numbers, days or microseconds (nothing where they are unknown).
    """

    path: str
    size: int
    bucket: int
    generation: int
    rows: int
    origins: tuple[int, ...] = ()
    bounds: tuple[tuple[str, float, float], ...] = ()

    def may_hold(self, ids: Sequence[int]) -> bool:
        """Whether rows of one of these source files (in order) may be in it."""
        at = bisect_left(ids, self.origins[0]) if self.origins else len(ids)
        return at < len(ids) and ids[at] <= self.origins[1]


@dataclass(frozen=True)
class LogEntry:
    id: int
    op: str
    state: str
    config: IndexConfig
    at: float = 0.0
    owner: str = ""
    enabled: bool = True
    schema: str = ""
    data: tuple[DataFile, ...] = ()
    #: Source: format, reader options, schema, root paths, indexed files, changes noted but not indexed, version.
    source_format: str = "parquet"
    source_options: dict[str, str] = field(default_factory=dict)
    source_schema: str = ""
    roots: tuple[str, ...] = ()
    files: tuple[FileEntry, ...] = ()
    pending_appended: tuple[FileEntry, ...] = ()
    pending_deleted: tuple[FileEntry, ...] = ()
    signature: str = ""
    source_version: int = -1
    history: tuple[tuple[str, int], ...] = ()
    stats: dict[str, Any] = field(default_factory=dict)

    @property
    def stable(self) -> bool:
        return self.state in states.STABLE

    @property
    def bytes(self) -> int:
        return sum(f.size for f in self.data)

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> LogEntry:
        d = json.loads(text)
        d["config"] = IndexConfig.from_dict(d["config"])
        d["data"] = tuple(DataFile(**(f | {"origins": tuple(f["origins"]), "bounds": tuple(map(tuple, f["bounds"]))})) for f in d["data"])
        for k in ("files", "pending_appended", "pending_deleted"):
            d[k] = tuple(FileEntry(**f) for f in d[k])
        d["roots"], d["history"] = tuple(d["roots"]), tuple(map(tuple, d["history"]))
        return LogEntry(**d)

    def but(self, **changes: Any) -> LogEntry:
        return replace(self, **changes)
