"""Operations on indexes: each notes its intent, checks the state, begins, runs, and commits or aborts."""

from __future__ import annotations

import getpass
import json
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex.config import ORIGIN, IndexConfig, while_set
from lakeindex.errors import ConcurrentOpAborted, ConfigError, LineageRequired, SourceChanged, StateError
from lakeindex.operators.kinds import KINDS, describe_files, scan, write_buckets
from lakeindex.oplog import states
from lakeindex.oplog.entry import DataFile, FileEntry, LogEntry
from lakeindex.oplog.store import OpLog
from lakeindex.sources.files import FileDelta, Source, diff, of_entry, resolve, signature

SMALL = 10 * 1024 * 1024


@dataclass
class Action:
    """The steps that every operation goes through. ``run`` does the work between begin and commit."""

    spark: SparkSession
    log: OpLog
    op: str
    run: Callable[[LogEntry], LogEntry]
    #: Called after each step with its name; tests make it fail there.
    watch: Callable[[str], None] = lambda step: None

    def __call__(self, draft: LogEntry) -> LogEntry:
        self.log.intend(self.op, getpass.getuser())
        self.watch("intent")
        running = self.log.begin(self.op, draft)
        self.watch("begin")
        try:
            done = self.run(running)
            self.watch("run")
            return self.log.commit(running, done)
        except ConcurrentOpAborted:
            raise
        finally:
            self.watch("end")


def _folder(log: OpLog, running: LogEntry) -> str:
    return f"{log.folder}/gen={running.id:010d}-{uuid.uuid4().hex[:8]}"


def build(spark: SparkSession, source: Source, files: tuple[FileEntry, ...], config: IndexConfig, path: str, generation: int) -> tuple[tuple[DataFile, ...], str]:
    """Writes an index's rows for some source files. Returns the index files and their schema."""
    kind = KINDS[config.kind]
    keep = config.lineage or kind.needs_origin
    df = source.with_origin(files) if keep else source.read(files)
    rows = kind.rows(df, config)
    kind.write(rows, config, path)
    return describe_files(spark, path, generation, kind.bucketed, config), rows.schema.json()


def create(spark: SparkSession, log: OpLog, df: DataFrame, config: IndexConfig, watch: Callable[[str], None] = lambda step: None, source_version: int = -1) -> LogEntry:
    """A new index over a plain read of files (or, for a view, over a query given by its SQL)."""
    view = config.kind == "view"
    source = _sources_of_view(df) if view else resolve(df)
    if not view:
        config.check(df.schema)
        if config.kind == "bloom" and not config.indexed and config.options.get("columns") != "*":
            raise ConfigError('a bloom index needs columns, or "*"')
    files, last = source.files(), log.latest()
    draft = LogEntry(
        last.id if last else 0, "create", last.state if last else states.GONE, config, source_format=source.format, source_options=source.options, source_schema=source.schema.json(),
        roots=source.roots, files=files, signature=signature(files), source_version=source_version, owner=getpass.getuser(),
    )

    def run(running: LogEntry) -> LogEntry:
        path = _folder(log, running)
        if view:
            KINDS["view"].write(df, config, path)
            data, schema = describe_files(spark, path, running.id, True, config), df.schema.json()
        else:
            data, schema = build(spark, source, files, config, path, running.id)
        return running.but(data=data, schema=schema, stats={"rows": sum(f.rows for f in data), "bytes": sum(f.size for f in data)})

    return Action(spark, log, "create", run, watch)(draft)


def _sources_of_view(df: DataFrame) -> Source:
    """All files below a query, as one source."""
    from lakeindex.plans.jvm import jvm_of
    from lakeindex.sources.files import tidy

    jvm = jvm_of(df.sparkSession)
    plan = df._jdf.queryExecution().analyzed()
    listed, roots = [], []
    for node in jvm.describe(plan):
        if "roots" in node:
            roots += [tidy(r) for r in node["roots"]]
            listed += jvm.files(jvm.plans.get(plan, node["i"])) or []
    return Source(df.sparkSession, "view", tuple(sorted(set(roots))), df.schema, {}, tuple(sorted(set(listed))))


def refresh(spark: SparkSession, log: OpLog, mode: str = "full", df: DataFrame | None = None, watch: Callable[[str], None] = lambda step: None, source_version: int = -1) -> LogEntry:
    """Brings an index up to its source: rebuilt, by its changes, or by noting them for queries to make up.

    ``df`` is the source as it is now, where it is not a listing of the recorded roots (a versioned one, or a view).
    """
    last = log.latest()
    if last is None or last.state != states.ACTIVE:
        raise StateError(f"refresh needs {states.ACTIVE}, the index is {last.state if last else states.GONE}")
    view = last.config.kind == "view"
    if view and (df is None or mode != "full"):
        raise ConfigError("a view is refreshed in full, from its query")
    source = _sources_of_view(df) if view else resolve(df) if df is not None else of_entry(spark, last)
    if not view and json.loads(source.schema.json()) != json.loads(last.source_schema) and mode != "full":
        raise SourceChanged("the source has another schema; refresh in full")
    files = source.files(last.files)
    delta = diff(last.files, files)
    kind, config = KINDS[last.config.kind], last.config
    if mode in ("incremental", "quick") and delta.deleted and not (config.lineage or kind.needs_origin):
        raise LineageRequired("deleted files need lineage; refresh in full")

    def run(running: LogEntry) -> LogEntry:
        if mode == "quick":
            return running.but(pending_appended=delta.appended, pending_deleted=delta.deleted, stats={**last.stats, "quick": True})
        path = _folder(log, running)
        if mode == "full":
            if view:
                kind.write(df, config, path)
                data, schema = describe_files(spark, path, running.id, True, config), df.schema.json()
            else:
                data, schema = build(spark, source, files, config, path, running.id)
        elif mode == "incremental":
            data, schema = _increment(spark, source, last, delta, path, running.id), last.schema
        else:
            raise ConfigError(f"bad refresh mode {mode!r}")
        return running.but(data=data, schema=schema, files=files, signature=signature(files), roots=source.roots, source_schema=source.schema.json(), pending_appended=(), pending_deleted=(), source_version=source_version, stats={"rows": sum(f.rows for f in data), "bytes": sum(f.size for f in data)})

    return Action(spark, log, "refresh", run, watch)(last)


def _increment(spark: SparkSession, source: Source, last: LogEntry, delta: FileDelta, path: str, generation: int) -> tuple[DataFile, ...]:
    """The files after a change: those with rows of deleted source files written anew, and a generation of the new rows."""
    kind, config = KINDS[last.config.kind], last.config
    gone = sorted(f.file_id for f in delta.deleted)
    hit = [f for f in last.data if f.may_hold(gone)]
    data = [f for f in last.data if not f.may_hold(gone)]
    if hit:
        left = scan(spark, last, hit).where(~F.col(ORIGIN).isin(*gone))
        _rewrite(left, config, f"{path}/kept")
        data += describe_files(spark, f"{path}/kept", generation, kind.bucketed, config)
    if delta.appended:
        data += build(spark, source, delta.appended, config, f"{path}/new", generation)[0]
    return tuple(f for f in data if f.rows)


def _rewrite(rows: DataFrame, config: IndexConfig, path: str) -> None:
    kind = KINDS[config.kind]
    if kind.bucketed:
        keys = kind.keys(config)
        # Spark drops the repartitioning of rows that lie in these buckets already, and must then still read bucket by bucket.
        with while_set(rows.sparkSession, "spark.sql.sources.bucketing.autoBucketedScan.enabled", False):
            write_buckets(rows.repartition(config.buckets, *keys), path, config.buckets, keys, config.sort)
    else:
        kind.write(rows, config, path)


def optimize(spark: SparkSession, log: OpLog, mode: str = "quick", threshold: int = SMALL, where: Callable[[DataFile], bool] | None = None, watch: Callable[[str], None] = lambda step: None) -> LogEntry:
    """Merges index files bucket by bucket: small ones (quick) or all (full). The source is not looked at."""
    last = log.latest()
    if last is None:
        raise StateError("no such index")
    by: dict[int, list[DataFile]] = {}
    for f in last.data:
        by.setdefault(f.bucket, []).append(f)
    small = where or (lambda f: f.size < threshold)
    chosen = [f for group in by.values() for pick in [[f for f in group if mode == "full" or small(f)]] if len(pick) > 1 for f in pick]
    kind = KINDS[last.config.kind]

    def run(running: LogEntry) -> LogEntry:
        if not chosen:
            return running
        path = _folder(log, running)
        _rewrite(scan(spark, last, chosen), last.config, path)
        data = (*[f for f in last.data if f not in chosen], *describe_files(spark, path, running.id, kind.bucketed, last.config))
        return running.but(data=data, stats={**last.stats, "bytes": sum(f.size for f in data)})

    return Action(spark, log, "optimize", run, watch)(last)


def _mark(spark: SparkSession, log: OpLog, op: str, change: Callable[[LogEntry], LogEntry] = lambda e: e, watch: Callable[[str], None] = lambda step: None) -> LogEntry:
    last = log.latest()
    if last is None:
        raise StateError("no such index")
    return Action(spark, log, op, change, watch)(last)


def delete(spark: SparkSession, log: OpLog, watch: Callable[[str], None] = lambda step: None) -> LogEntry:
    """Hides the index from new queries; its files stay."""
    return _mark(spark, log, "delete", watch=watch)


def restore(spark: SparkSession, log: OpLog, watch: Callable[[str], None] = lambda step: None) -> LogEntry:
    return _mark(spark, log, "restore", watch=watch)


def generations(log: OpLog, entry: LogEntry) -> set[str]:
    """The folders that a snapshot's files lie in."""
    return {f.path.removeprefix(log.folder + "/").split("/")[0] for f in entry.data}


def _free(log: OpLog, keep: set[str]) -> None:
    for name in log.store.names(log.folder):
        if name.startswith("gen=") and name not in keep:
            log.store.delete(f"{log.folder}/{name}")


def vacuum(spark: SparkSession, log: OpLog, unreferenced_only: bool = False, keep_versions: bool = True, watch: Callable[[str], None] = lambda step: None) -> LogEntry | None:
    """Frees what a deleted index holds; or, of an active one, generations that its snapshot no longer names.

    The latter runs as an optimization does, under the log, so that no other operation writes meanwhile. It spares the
    snapshots of source versions, which queries of past versions use, unless ``keep_versions`` is off.
    """
    last = log.latest()
    if last is None:
        raise StateError("no such index")

    def clear(running: LogEntry) -> LogEntry:
        versions = [e for e in log.entries() if e.state == states.ACTIVE and e.source_version >= 0] if keep_versions else []
        _free(log, generations(log, last).union(*(generations(log, e) for e in versions)))
        return running

    def run(running: LogEntry) -> LogEntry:
        _free(log, set())
        return running.but(data=(), stats={})

    return Action(spark, log, "optimize" if unreferenced_only else "vacuum", clear if unreferenced_only else run, watch)(last)


def cancel(spark: SparkSession, log: OpLog) -> LogEntry:
    """Ends an operation that got stuck: back to the last stable state and its snapshot, or, of a vacuum, on to its end."""
    last = log.latest()
    if last is None:
        raise StateError("no such index")
    state = states.cancelled(last.state)
    base: Any = log.latest_stable() or last.but(data=(), files=(), stats={})
    if state == states.GONE:
        _free(log, set())
        base = base.but(data=(), stats={})
    return log.put(base.but(id=last.id + 1, op="cancel", state=state))


def fragmentation(entry: LogEntry, threshold: int = SMALL) -> dict[str, float]:
    """Mean files a bucket, and the share of bytes in files below the threshold."""
    buckets = len({f.bucket for f in entry.data}) or 1
    return {"files_per_bucket": len(entry.data) / buckets, "small_share": sum(f.size for f in entry.data if f.size < threshold) / max(1, entry.bytes)}


def choose_mode(entry: LogEntry, delta: FileDelta, quick_ratio: float = 0.02, full_ratio: float = 0.5) -> str:
    """Quick for little, full when most was replaced or deletes cannot be traced, incremental between."""
    base = max(1, sum(f.size for f in entry.files))
    changed = sum(f.size for f in (*delta.appended, *delta.deleted)) / base
    if not delta:
        return "none"
    if delta.deleted and not (entry.config.lineage or KINDS[entry.config.kind].needs_origin):
        return "full"
    return "quick" if changed <= quick_ratio else "full" if changed >= full_ratio else "incremental"
