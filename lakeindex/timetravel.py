"""Queries of past versions of a versioned source through the index snapshot that lies nearest."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex.config import ORIGIN
from lakeindex.operators.actions import generations
from lakeindex.operators.kinds import KINDS, scan
from lakeindex.oplog import states
from lakeindex.oplog.entry import LogEntry
from lakeindex.plans.session import catalog_of
from lakeindex.sources.files import FileDelta, diff
from lakeindex.sources.versioned import VersionedLake


@dataclass(frozen=True)
class Distance:
    """How far an index snapshot is from a version: files to scan besides it, files whose rows to leave out."""

    entry: LogEntry
    scan: int
    drop: int

    @property
    def cost(self) -> int:
        return self.scan + self.drop


def snapshots(spark: SparkSession, name: str) -> list[LogEntry]:
    """All snapshots of an index that are bound to a source version and still have their files."""
    log = catalog_of(spark).log(name)
    there = set(log.store.names(log.folder))
    return [e for e in log.entries() if e.state == states.ACTIVE and e.source_version >= 0 and e.data and generations(log, e) <= there]


def distances(spark: SparkSession, lake: VersionedLake, name: str, version: int) -> list[Distance]:
    """Every snapshot that can answer the version; without lineage only those of which nothing must be left out.

    A snapshot may be later than the version: rows of files added since are left out, files removed since are scanned.
    """
    out = []
    for e in snapshots(spark, name):
        added, removed = lake.delta(e.source_version, version)
        if removed and not (e.config.lineage or KINDS[e.config.kind].needs_origin):
            continue
        out.append(Distance(e, len(added), len(removed)))
    return out


def pick_snapshot(spark: SparkSession, lake: VersionedLake, name: str, version: int) -> Distance | None:
    """The nearest by files scanned and dropped; of equals the later one."""
    return min(distances(spark, lake, name, version), key=lambda d: (d.cost, -d.entry.source_version), default=None)


def read_version(spark: SparkSession, lake: VersionedLake, name: str, version: int) -> DataFrame:
    """A version's rows, in the index's columns, by its nearest snapshot and what that lacks."""
    best = pick_snapshot(spark, lake, name, version)
    source = lake.source(version)
    if best is None:
        return source.read()
    e = best.entry
    columns = [*e.config.indexed, *e.config.included]
    delta: FileDelta = diff(e.files, source.files(e.files))
    rows = scan(spark, e)
    if delta.deleted:
        rows = rows.where(~F.col(ORIGIN).isin(*[f.file_id for f in delta.deleted]))
    rows = rows.select(*columns)
    return rows.unionByName(source.read(delta.appended).select(*columns)) if delta.appended else rows
