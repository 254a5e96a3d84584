"""Switching the rewriting on and off in a session, and the catalog of indexes it sees."""

from __future__ import annotations

import contextlib
import json
import threading
from collections.abc import Iterator
from typing import Any

from pyspark.sql import DataFrame, SparkSession

from lakeindex.config import setting
from lakeindex.operators.kinds import relation
from lakeindex.oplog import states
from lakeindex.oplog.entry import LogEntry
from lakeindex.oplog.store import HadoopStore, OpLog
from lakeindex.plans.jvm import jvm_of
from lakeindex.plans.rules import Rewriter
from lakeindex.sources.files import tidy


class Catalog:
    """The indexes below a system path, read from their logs and kept until some log has a newer record."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.store = spark, HadoopStore(spark)
        self.pauses, self._lock = 0, threading.Lock()
        self._entries: list[LogEntry] | None = None
        self._heads = ""
        self.warm: dict[str, list[DataFrame]] = {}
        self._relations: dict[tuple[str, int, int], Any] = {}
        self._views: dict[tuple[str, int], Any] = {}

    @property
    def system(self) -> str:
        path = setting(self.spark, "system.path")
        return tidy(path) if path else ""

    def base(self, namespace: str = "") -> str:
        return f"{self.system}/indexes" + (f"/{namespace}" if namespace else "")

    def log(self, name: str, namespace: str | None = None) -> OpLog:
        return OpLog(self.store, f"{self.base(setting(self.spark, 'namespace') if namespace is None else namespace)}/{name}")

    def names(self) -> list[str]:
        return [x for x in self.store.names(self.base(setting(self.spark, "namespace"))) if x]

    def forget(self) -> None:
        self._entries = None

    def look(self) -> None:
        """Forgets what it knows where any writer, here or elsewhere, has added a record; once for each planning."""
        if not self.system:
            return
        base = self.base(setting(self.spark, "namespace"))
        heads = base + "\n" + jvm_of(self.spark).heads(base)
        if heads != self._heads:
            self.forget()
            self._heads = heads

    def visible(self) -> list[LogEntry]:
        """The snapshots that new queries may use."""
        if not self.system:
            return []
        if self._entries is None:
            out = []
            for name in self.names():
                log = self.log(name)
                last = log.latest()
                if last is None or last.state not in states.READABLE or not last.enabled:
                    continue
                stable = last if last.stable else log.latest_stable()
                if stable is not None and stable.state == states.ACTIVE:
                    out.append(stable)
            self._entries = out
        return self._entries

    def roots(self) -> set[str]:
        return {r for e in self.visible() for r in e.roots}

    def relation(self, entry: LogEntry) -> Any:
        key = (entry.config.name, entry.id, hash(tuple(f.path for f in entry.data)))
        if key not in self._relations:
            self._relations[key] = relation(self.spark, entry)
        return self._relations[key]

    def view_plan(self, entry: LogEntry) -> Any:
        """The optimized plan of a view's query, without any rewriting."""
        key = (entry.config.name, entry.id)
        if key not in self._views:
            with self.paused():
                try:
                    self._views[key] = self.spark.sql(entry.config.options["sql"])._jdf.queryExecution().optimizedPlan()
                except Exception:
                    self._views[key] = None
        return self._views[key]

    def view_fresh(self, entry: LogEntry) -> bool:
        from lakeindex.operators.actions import _sources_of_view
        from lakeindex.sources.files import signature

        with self.paused():
            return signature(_sources_of_view(self.spark.sql(entry.config.options["sql"])).files(entry.files)) == entry.signature

    @contextlib.contextmanager
    def paused(self) -> Iterator[None]:
        """No rewriting meanwhile: for the index machinery's own jobs."""
        with self._lock:
            self.pauses += 1
        try:
            yield
        finally:
            with self._lock:
                self.pauses -= 1


class _Callback:
    """Called by the optimizer with a plan. Any failure leaves the plan as it is: right answers come first."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.catalog = spark, catalog_of(spark)
        self.rewriter = Rewriter(spark, self.catalog)
        self.lock = threading.RLock()
        self.errors: list[str] = []

    def apply(self, plan: Any) -> Any:
        if self.catalog.pauses:
            return plan
        with self.lock:
            try:
                with self.catalog.paused():
                    return self.rewriter.apply(plan)
            except Exception as e:
                self.errors.append(str(e)[:2000])
                return plan

    class Java:
        implements = ["java.util.function.UnaryOperator"]


_catalogs: dict[int, Catalog] = {}
_rules: dict[int, tuple[_Callback, Any]] = {}


def catalog_of(spark: SparkSession) -> Catalog:
    key = id(spark._jsparkSession)
    if key not in _catalogs or _catalogs[key].spark._jsparkSession is not spark._jsparkSession:
        _catalogs[key] = Catalog(spark)
    return _catalogs[key]


def _set(spark: SparkSession, rules: list[Any]) -> None:
    experimental = spark._jsparkSession.experimental()
    getattr(experimental, "extraOptimizations_$eq")(spark._jvm.PythonUtils.toSeq(jvm_of(spark).list(rules)))


def enable(spark: SparkSession) -> None:
    """From now on the session's queries use indexes, unchanged."""
    from pyspark.java_gateway import ensure_callback_server_started

    key = id(spark._jsparkSession)
    if key not in _rules:
        ensure_callback_server_started(spark.sparkContext._gateway)
        callback = _Callback(spark)
        _rules[key] = (callback, jvm_of(spark).rule(callback))
    _set(spark, [_rules[key][1]])


def disable(spark: SparkSession) -> None:
    _set(spark, [])


def is_enabled(spark: SparkSession) -> bool:
    return spark._jsparkSession.experimental().extraOptimizations().size() > 0


#: Failures of ``rewrite``, which gave the plain query back.
failed: list[str] = []


def errors(spark: SparkSession) -> list[str]:
    """What went wrong inside the optimizer so far; the queries concerned ran without indexes."""
    key = id(spark._jsparkSession)
    return failed + (_rules[key][0].errors if key in _rules else [])


@contextlib.contextmanager
def hint_indexes(spark: SparkSession, names: list[str]) -> Iterator[None]:
    """Only these indexes meanwhile."""
    before = setting(spark, "hint")
    spark.conf.set("lakeindex.hint", ",".join(names))
    try:
        yield
    finally:
        spark.conf.set("lakeindex.hint", before)


def rewrite(df: DataFrame) -> DataFrame:
    """A DataFrame of the rewritten plan, without switching anything on: for sessions that cannot take rules."""
    spark = df.sparkSession
    catalog = catalog_of(spark)
    with catalog.paused():
        try:
            plan = df._jdf.queryExecution().optimizedPlan()
            return jvm_of(spark).frame(Rewriter(spark, catalog).apply(plan))
        except Exception as e:
            failed.append(str(e)[:2000])
            return df


def executed(df: DataFrame) -> str:
    """The physical plan as text."""
    return df._jdf.queryExecution().executedPlan().toString()


def entry_json(entry: LogEntry) -> dict:
    return json.loads(entry.to_json())
