"""The experiments over whole workloads: gains by query and format, a changing table in four arms, and cores.

Every workload runs with the indexes that the advisor recommends for it, as many at most as the published study had.
``python -m lakeindex.workloads.figures <sf_dir>`` prints all of them with more runs than the registered queries take.
"""

from __future__ import annotations

import re
import sys
import threading
import time
import uuid
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager, suppress
from functools import partial
from typing import Any

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex import measures
from lakeindex.api import Indexes
from lakeindex.config import IndexConfig
from lakeindex.plans.session import rewrite
from lakeindex.workloads import benchmarks, lab
from lakeindex.workloads.mechanics import query, rows, settings

#: Indexes a workload may have, and its tables.
LIMITS = {"tpch": 16, "ds": 37, "cust": 13}
_FORMATS = ("csv", "parquet")
#: Milliseconds that a held slot sleeps at most.
HELD_MS = 3_600_000
_built: dict[tuple[int, str, str, str], tuple[str, dict[str, DataFrame]]] = {}


def workload(group: str) -> dict[str, tuple[str, str]]:
    """Queries by name, as Spark and as DuckDB spell them."""
    if group == "cust":
        return {k: (v, v) for k, v in benchmarks.CUSTOMER.items()} | benchmarks.CUSTOMER_BOTH
    return {k: (v, v) for k, v in {"tpch": benchmarks.TPCH, "ds": benchmarks.TPCDS}[group].items()}


def _register(frames: dict[str, DataFrame]) -> None:
    for name, df in frames.items():
        df.createOrReplaceTempView(name)


def read_by(group: str) -> list[str]:
    """The tables that a workload's queries name."""
    words = set(re.findall(r"\w+", " ".join(a for a, _ in workload(group).values())))
    return [t for t in lab.TABLES if t in words]


def copies(spark: SparkSession, sf_dir: str, fmt: str, names: list[str]) -> dict[str, DataFrame]:
    """Some tables in a format: Parquet as they are, others written once to the scratch folder (no nested columns in CSV)."""
    frames = {name: lab.tables(spark, sf_dir)[name] for name in names}
    if fmt == "parquet":
        return frames
    path, out = f"{lab.root(spark)}/copies/{lab.namespace(sf_dir, fmt)}", {}
    for name, df in frames.items():
        key = id(spark._jsparkSession), sf_dir, fmt, f"copy of {name}"
        if key not in _built:
            flat = df.select(*[f.name for f in df.schema if f.dataType.typeName() not in ("array", "map", "struct")])
            options = {"escape": '"', "multiLine": str(any(f.dataType.typeName() == "string" for f in flat.schema) and name in ("documents", "pages", "benchmark", "conversations")).lower()} if fmt == "csv" else {}
            flat.write.mode("overwrite").options(**options).format(fmt).save(f"{path}/{name}")
            _built[key] = "", {name: spark.read.schema(flat.schema).options(**options).format(fmt).load(f"{path}/{name}")}
        out |= _built[key][1]
    return out


@contextmanager
def arm(spark: SparkSession, sf_dir: str, group: str, fmt: str) -> Iterator[Indexes]:
    """The tables in a format under their names, and the indexes recommended for a workload over them, built once."""
    frames = copies(spark, sf_dir, fmt, read_by(group))
    _register(frames)
    key = id(spark._jsparkSession), sf_dir, fmt, group
    ix = lab.use(spark, sf_dir, f"{group}{fmt}")
    try:
        with settings(spark, spark__sql__autoBroadcastJoinThreshold="1m"):
            if key not in _built:
                ix.build([spark.sql(a) for a, _ in workload(group).values()], LIMITS[group])
                _built[key] = "", frames
            yield ix
    finally:
        lab.tables(spark, sf_dir)
        lab.use(spark, sf_dir)


def seconds(df: DataFrame, runs: int) -> float:
    return measures.timed(lambda: df.write.format("noop").mode("overwrite").save(), runs, 1 if runs > 1 else 0)


def gains(spark: SparkSession, sf_dir: str, group: str, fmt: str, runs: int = 2) -> list[tuple]:
    """``workload, format, query, base_sec, index_sec, gain_pct, speedup``, and the two gains of the whole workload."""
    out = []
    with arm(spark, sf_dir, group, fmt):
        for name, (sql, _) in workload(group).items():
            a, b = seconds(spark.sql(sql), runs), seconds(rewrite(spark.sql(sql)), runs)
            out.append((group, fmt, name, a, b, measures.gain(a, b), a / b))
    a, b = sum(r[3] for r in out), sum(r[4] for r in out)
    whole = measures.workload_gain([(r[3], r[4]) for r in out])
    return out + [(group, fmt, how.replace("_", " "), a, b, pct, a / b) for how, pct in whole.items()]


#: Reports of seconds, without SQL.
TIMED = {"k10_gain_by_cores", "k11_hybrid_times", *(f"x04_{what}_{group}" for what in ("gains", "index_set") for group in LIMITS)}
_GAINS = "workload string, format string, query string, base_sec double, index_sec double, gain_pct double, speedup double"

for _group in LIMITS:

    @query(f"x04_gains_{_group}")
    def _gains(spark, sf_dir, group=_group):
        """Gain of every query of a workload on CSV and on Parquet."""
        return rows(spark, [r for fmt in _FORMATS for r in gains(spark, sf_dir, group, fmt)], _GAINS)

    def _counts(group: str) -> str:
        return " UNION ALL ".join(f"SELECT '{k}' AS query, count(*) AS n FROM ({b}) AS q_{k}" for k, (_, b) in workload(group).items())

    @query(f"x04_rows_{_group}", _counts(_group))
    def _rows(spark, sf_dir, group=_group):
        """Rows of every query of a workload over CSV through its recommended indexes."""
        with arm(spark, sf_dir, group, "csv"):
            return rows(spark, [(k, rewrite(spark.sql(a)).count()) for k, (a, _) in workload(group).items()], "query string, n long")

    @query(f"x04_index_set_{_group}")
    def _set(spark, sf_dir, group=_group):
        """The indexes recommended for a workload, as they were built."""
        with arm(spark, sf_dir, group, "parquet") as ix:
            return rows(spark, [tuple(r) for r in ix.list().select("name", "kind", "buckets", "rows", "bytes").collect()], "name string, kind string, buckets int, rows long, bytes long")


# --- a changing table -------------------------------------------------------------------------------------------

#: Files at first, added and taken away: the study's five tuples, scaled down a thousandfold, and those that small tables bear.
TUPLES = {True: ((250, 1, 0), (999, 0, 1), (99, 0, 1), (75, 25, 0), (100, 50, 0)), False: ((50, 1, 0), (60, 0, 1), (40, 0, 2), (12, 4, 0), (12, 6, 0))}


#: Rows of lineitem from which on the study's tuples are taken.
LARGE = 500_000


def tuples(spark: SparkSession, sf_dir: str) -> tuple[tuple[int, int, int], ...]:
    """All tuples that a scale factor bears, by its rows."""
    return TUPLES[lab.tables(spark, sf_dir)["lineitem"].count() >= LARGE]


def together(spark: SparkSession, jobs: list[Callable[[], Any]]) -> None:
    """Does some jobs at once, so that one has the slots that the last tasks of another leave idle. All have ended when it returns."""
    carried = inheritable_thread_target(spark)  # job group and tags go with the jobs
    with ThreadPoolExecutor(len(jobs)) as pool:
        done = [pool.submit(carried(job)) for job in jobs]
    for d in done:
        d.result()


def _others(spark: SparkSession, sf_dir: str) -> Indexes:
    """An empty namespace, but for the indexes of the tables that stay."""
    (ix, _), frames = lab.fresh(spark, sf_dir), lab.tables(spark, sf_dir)
    stay = {name: index for name, index in lab.INDEX_SET.items() if index[0] not in ("lineitem", "events")}
    together(spark, [partial(ix.create, frames[table], IndexConfig(name, keys, payload, 8, kind=kind)) for name, (table, keys, payload, kind) in stay.items()])
    return ix


def _changing(spark: SparkSession, sf_dir: str, ix: Indexes, base: int, appended: int, deleted: int) -> tuple[list[str], dict[str, DataFrame]]:
    """A copy of lineitem in files that change after its indexes were made; the other tables stay. Returns the indexes' names and the tables."""
    frames, path = dict(lab.tables(spark, sf_dir)), f"{lab.root(spark)}/data/{uuid.uuid4().hex[:8]}"
    li, n = frames["lineitem"], base + appended
    lab.chunks(li, path, range(base), "l_orderkey", n)
    source = spark.read.parquet(path)
    made = [IndexConfig(f"{name}_{base}_{appended}_{deleted}", keys, payload, 8, True, kind=kind) for name, (table, keys, payload, kind) in lab.INDEX_SET.items() if table == "lineitem"]
    together(spark, [partial(ix.create, source, config) for config in made])
    if appended:
        lab.chunks(li, path, range(base, n), "l_orderkey", n)
    lab.drop_files(spark, [f"{path}/chunk={k}" for k in range(deleted)])
    frames["lineitem"] = spark.read.parquet(path)
    return [config.name for config in made], frames


def arms(spark: SparkSession, sf_dir: str, changes: tuple[tuple[int, int, int], ...], runs: int = 1) -> Iterator[tuple]:
    """Seconds of the 22 queries over a changed lineitem: no index, indexes of the other tables, stale ones made up for, fresh ones.

    The other tables' indexes are the same for all changes and built once; so is the code compiled once, by a first run that does not count.
    """
    sql = [a for a, _ in workload("tpch").values()]
    total = lambda make: sum(seconds(make(q), runs) for q in sql)
    try:
        ix = _others(spark, sf_dir)
        for k, change in enumerate(changes):
            names, frames = _changing(spark, sf_dir, ix, *change)
            _register(frames)
            with settings(spark, spark__sql__autoBroadcastJoinThreshold="1m", lakeindex__hybrid__max_append_ratio="1"):
                if not k:
                    total(spark.sql)
                times = [total(spark.sql)]
                for on in ("false", "true"):
                    with settings(spark, lakeindex__hybrid__enabled=on):
                        times.append(total(lambda q: rewrite(spark.sql(q))))
                together(spark, [partial(ix.refresh, name, "incremental") for name in names])
                times.append(total(lambda q: rewrite(spark.sql(q))))
            for name in names:
                ix.delete(name)
            yield (*change, *times)
    finally:
        lab.tables(spark, sf_dir)
        lab.use(spark, sf_dir)


_ARMS = "base int, appended int, deleted int, no_index_sec double, partial_sec double, hybrid_sec double, fresh_sec double"


@query("k11_hybrid_times")
def k11(spark, sf_dir):
    """The four arms for each of the tuples that the tables bear."""
    return rows(spark, list(arms(spark, sf_dir, tuples(spark, sf_dir))), _ARMS)


def _changed_rows(spark: SparkSession, sf_dir: str, base: int, appended: int, deleted: int) -> DataFrame:
    _, frames = _changing(spark, sf_dir, _others(spark, sf_dir), base, appended, deleted)
    try:
        _register(frames)
        with settings(spark, lakeindex__hybrid__enabled="true", lakeindex__hybrid__max_append_ratio="1"):
            return rows(spark, [(k, rewrite(spark.sql(a)).count()) for k, (a, _) in workload("tpch").items()], "query string, n long")
    finally:
        lab.tables(spark, sf_dir)
        lab.use(spark, sf_dir)


def _tpch_counts(where: str) -> str:
    return f"WITH lineitem AS (SELECT * FROM main.lineitem WHERE {where}) " + " UNION ALL ".join(f"SELECT '{k}' AS query, count(*) AS n FROM ({b}) AS q_{k}" for k, (_, b) in workload("tpch").items())


@query("x05_rows_appended", _tpch_counts("true"))
def x05_appended(spark, sf_dir):
    """Rows of the 22 queries through stale indexes, a third of the files added since."""
    return _changed_rows(spark, sf_dir, 12, 6, 0)


@query("x05_rows_deleted", _tpch_counts("l_orderkey % 40 >= 2"))
def x05_deleted(spark, sf_dir):
    """Rows of the 22 queries through stale indexes, two of forty files gone since."""
    return _changed_rows(spark, sf_dir, 40, 0, 2)


# --- cores ------------------------------------------------------------------------------------------------------


def slots(spark: SparkSession) -> int:
    """Tasks that the session runs at once."""
    found = spark.sparkContext._jsc.sc().statusStore().executorList(True)
    return sum(found.apply(i).totalCores() for i in range(found.size()))


@contextmanager
def held(spark: SparkSession, n: int) -> Iterator[None]:
    """``n`` of the session's slots taken by tasks that sleep, so that whatever else runs has the other ones."""
    sc, group = spark.sparkContext, f"held-{uuid.uuid4().hex}"

    def hold() -> None:
        sc.setJobGroup(group, "slots held", interruptOnCancel=True)
        with suppress(Exception):  # it ends by being cancelled
            spark.range(0, n, 1, n).select(F.expr(f"java_method('java.lang.Thread', 'sleep', id + {HELD_MS}L)")).collect()

    def asleep() -> int:
        stages = [s for job in sc.statusTracker().getJobIdsForGroup(group) if (j := sc.statusTracker().getJobInfo(job)) for s in j.stageIds]
        return sum(info.numActiveTasks for s in stages if (info := sc.statusTracker().getStageInfo(s)))

    thread, end = threading.Thread(target=hold, daemon=True), time.monotonic() + 120
    if n > 0:
        thread.start()
    try:
        while n > 0 and asleep() < n:
            if time.monotonic() > end or not thread.is_alive():
                raise RuntimeError(f"{n} of {slots(spark)} slots could not be held")
            time.sleep(0.05)
        yield
    finally:
        while thread.is_alive():
            sc.cancelJobGroup(group)
            thread.join(1)


def by_cores(spark: SparkSession, sf_dir: str, cores: tuple[int, ...] = (1, 2, 4), buckets: int = 200) -> list[tuple]:
    """Seconds to build the index set, and of one join without and with it, where all but so many of the session's cores are held.

    All is measured in the one session, for a second one beside it needs as much memory again. More cores than the session
    has can't be measured: such numbers are taken as all that it has. What is measured first would pay for code that is not yet
    compiled, so the whole is run once before. Planning and the JVM's own threads are not held to the cores.
    """
    frames, out, there = lab.tables(spark, sf_dir), [], slots(spark)
    sql = next(iter(benchmarks.MICRO.values()))

    def measured(runs: int) -> tuple[float, float, float]:
        ix, _ = lab.fresh(spark, sf_dir)
        start = time.perf_counter()
        for name, (table, keys, payload, kind) in lab.INDEX_SET.items():
            ix.create(frames[table], IndexConfig(name, keys, payload, buckets, kind=kind))
        build = time.perf_counter() - start
        return build, seconds(spark.sql(sql), runs), seconds(rewrite(spark.sql(sql)), runs)

    try:
        with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
            measured(1)
            for n in sorted({min(n, there) for n in cores}):
                with held(spark, there - n):
                    build, a, b = measured(4)
                out.append((n, buckets, build, a, b, measures.gain(a, b)))
    finally:
        lab.use(spark, sf_dir)
    return out


@query("k10_gain_by_cores")
def k10(spark, sf_dir):
    """Creation time of the index set and the gain of the join by cores, at a fixed number of buckets."""
    return rows(spark, by_cores(spark, sf_dir, (1, 4), 8), "cores int, buckets int, build_sec double, base_sec double, index_sec double, gain_pct double")


def session(cores: int | str) -> SparkSession:
    made = (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.host", "127.0.0.1")
        .getOrCreate()
    )
    made.sparkContext.setLogLevel("ERROR")
    return made


def main(sf_dir: str) -> None:
    spark = session("8")
    for group in LIMITS:
        for fmt in _FORMATS:
            for r in gains(spark, sf_dir, group, fmt, 3):
                print(*r, sep="\t", flush=True)
    for r in arms(spark, sf_dir, tuples(spark, sf_dir), runs=2):
        print("arms", *r, sep="\t", flush=True)
    for r in by_cores(spark, sf_dir, (1, 2, 4, 8)):
        print("cores", *r, sep="\t", flush=True)
    spark.stop()


if __name__ == "__main__":
    main(sys.argv[1])
