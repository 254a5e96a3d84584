"""The facade: everything that a user does with indexes."""

from __future__ import annotations

import re
from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex.advisor import Advisor
from lakeindex.config import IndexConfig
from lakeindex.errors import ConfigError
from lakeindex.operators import actions
from lakeindex.operators.kinds import scan
from lakeindex.oplog.entry import LogEntry
from lakeindex.plans.explain import explain
from lakeindex.plans.session import catalog_of


class Indexes:
    """Indexes of a session's system path (``lakeindex.system.path``) and namespace."""

    def __init__(self, spark: SparkSession, system: str | None = None) -> None:
        if system is not None:
            spark.conf.set("lakeindex.system.path", system)
            catalog_of(spark).forget()
        self.spark, self.catalog = spark, catalog_of(spark)

    def _do(self, action: Callable[..., Any], name: str, *args: Any, namespace: str | None = None, **kw: Any) -> Any:
        with self.catalog.paused():
            try:
                return action(self.spark, self.catalog.log(name, namespace), *args, **kw)
            finally:
                self.catalog.forget()

    def create(self, df: DataFrame, config: IndexConfig, **kw: Any) -> LogEntry:
        return self._do(actions.create, config.name, df, config, **kw)

    def create_view(self, name: str, sql: str, keys: list[str], buckets: int = 8) -> LogEntry:
        """A materialized view: the result of a query, which equal parts of later queries are read from."""
        with self.catalog.paused():
            df = self.spark.sql(sql)
        return self.create(df, IndexConfig(name, tuple(keys), (), buckets, kind="view", options={"sql": sql, "columns": df.columns}))

    def refresh(self, name: str, mode: str = "full", **kw: Any) -> LogEntry:
        last = self.entry(name)
        if last.config.kind == "view" and "df" not in kw:
            with self.catalog.paused():
                kw["df"] = self.spark.sql(last.config.options["sql"])
        return self._do(actions.refresh, name, mode, **kw)

    def optimize(self, name: str, mode: str = "quick", **kw: Any) -> LogEntry:
        return self._do(actions.optimize, name, mode, **kw)

    def delete(self, name: str) -> LogEntry:
        return self._do(actions.delete, name)

    def restore(self, name: str) -> LogEntry:
        return self._do(actions.restore, name)

    def vacuum(self, name: str, unreferenced_only: bool = False, keep_versions: bool = True) -> LogEntry:
        return self._do(actions.vacuum, name, unreferenced_only, keep_versions)

    def cancel(self, name: str) -> LogEntry:
        return self._do(actions.cancel, name)

    def entry(self, name: str) -> LogEntry:
        last = self.catalog.log(name).latest()
        if last is None:
            raise ConfigError(f"no index {name!r}")
        return last

    def read(self, name: str) -> DataFrame:
        """An index's rows."""
        return scan(self.spark, self.entry(name))

    def list(self) -> DataFrame:
        rows = []
        for name in self.catalog.names():
            e = self.catalog.log(name).latest()
            if e is not None:
                rows.append((name, e.config.kind, e.state, list(e.config.indexed), list(e.config.included), e.config.buckets, len(e.files), len(e.data), sum(f.rows for f in e.data), e.bytes))
        return self.spark.createDataFrame(rows, "name string, kind string, state string, indexed array<string>, included array<string>, buckets int, source_files int, index_files int, rows long, bytes long")

    def describe(self, name: str) -> DataFrame:
        e = self.entry(name)
        rows = [(f.path, f.bucket, f.generation, f.rows, f.size, list(f.origins)) for f in e.data]
        return self.spark.createDataFrame(rows, "path string, bucket int, generation int, rows long, size long, origins array<long>")

    def history(self, name: str) -> DataFrame:
        rows = [(e.id, e.op, e.state, float(e.at)) for e in self.catalog.log(name).entries()]
        return self.spark.createDataFrame(rows, "id int, op string, state string, at double")

    def explain(self, df: DataFrame) -> DataFrame:
        return explain(df)

    def advisor(self, workload: list[DataFrame]) -> Advisor:
        return Advisor(self.spark, workload)

    def what_if(self, workload: list[DataFrame], configs: list[tuple[DataFrame, IndexConfig]]) -> DataFrame:
        """Costs of each query as it is and as it would be with indexes that need not exist."""
        return Advisor(self.spark, workload).what_if(configs)

    def recommend(self, workload: list[DataFrame], max_indexes: int = 10, budget_bytes: int = 1 << 60) -> DataFrame:
        return Advisor(self.spark, workload).recommend(max_indexes, budget_bytes)

    def build(self, workload: list[DataFrame], max_indexes: int = 10, budget_bytes: int = 1 << 60, buckets: int = 8) -> list[LogEntry]:
        """Creates the indexes that ``recommend`` names."""
        advisor = Advisor(self.spark, workload)
        return [self.create(advisor.source_of(e), e.config) for e in advisor.choose(max_indexes, budget_bytes, buckets=buckets)[0]]

    def audit(self, workload: list[DataFrame]) -> DataFrame:
        return Advisor(self.spark, workload).audit()

    def warm(self, name: str, columns: list[str] | None = None) -> DataFrame:
        """Keeps (some columns of) an index in the executors' storage, until ``unwarm``."""
        df = self.read(name)
        df = (df.select(*columns) if columns else df).persist()
        self.catalog.warm.setdefault((self.catalog.log(name).folder), []).append(df)
        return df

    def unwarm(self, name: str) -> int:
        """Lets go of all that ``warm`` keeps of an index; returns how many tables that were."""
        kept = self.catalog.warm.pop(self.catalog.log(name).folder, [])
        for df in kept:
            df.unpersist()
        return len(kept)

    def forget_rows(self, name: str, column: str, value: Any, rewrite_file: Callable[[str, DataFrame], None]) -> list[str]:
        """Finds the source files with a value through a locator or lineage index, and hands each over with the rows that stay."""
        e = self.entry(name)
        with self.catalog.paused():
            rows = self.read(name).where(F.col(column) == value)
            ids = {r[0] for r in rows.select("__origin").distinct().collect()}  # at most the source's files, which the entry lists
            out = []
            for f in e.files:
                if f.file_id in ids:
                    df = self.spark.read.format(e.source_format).options(**e.source_options).load(f.path)
                    rewrite_file(f.path, df.where(F.col(column).isNull() | (F.col(column) != value)))
                    out.append(f.path)
        return out


_CREATE = re.compile(r"\s*CREATE\s+(?:(\w+)\s+)?INDEX\s+(\w+)\s+ON\s+(\S+)\s*\(([^)]*)\)(?:\s*INCLUDE\s*\(([^)]*)\))?(?:\s+BUCKETS\s+(\d+))?(\s+LINEAGE)?\s*;?\s*$", re.I)
_OTHER = re.compile(r"\s*(DROP|RESTORE|VACUUM|CANCEL|REFRESH|OPTIMIZE)\s+INDEX\s+(\w+)(?:\s+(FULL|QUICK|INCREMENTAL))?\s*;?\s*$", re.I)


def sql_command(spark: SparkSession, text: str) -> DataFrame:
    """Index statements as SQL text: ``CREATE [kind] INDEX name ON table (keys) INCLUDE (columns) BUCKETS n LINEAGE`` and the others."""
    ix = Indexes(spark)
    names = lambda s: tuple(x.strip() for x in (s or "").split(",") if x.strip())
    if m := _CREATE.match(text):
        kind, name, table, keys, more, n, lineage = m.groups()
        ix.create(spark.table(table), IndexConfig(name, names(keys), names(more), int(n or 8), bool(lineage), kind=(kind or "covering").lower()))
    elif m := _OTHER.match(text):
        verb, name, mode = m[1].lower(), m[2], (m[3] or "").lower()
        if verb in ("refresh", "optimize"):
            getattr(ix, verb)(name, mode or {"refresh": "full", "optimize": "quick"}[verb])
        else:
            {"drop": ix.delete, "restore": ix.restore, "vacuum": ix.vacuum, "cancel": ix.cancel}[verb](name)
    else:
        raise ConfigError(f"not an index statement: {text!r}")
    return ix.list()
