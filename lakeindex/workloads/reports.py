"""Measures and experiments as queries. Reports of seconds have no SQL twin: only the number of their rows is fixed."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex import measures
from lakeindex.config import IndexConfig
from lakeindex.plans.session import rewrite
from lakeindex.workloads.benchmarks import MICRO
from lakeindex.workloads.lab import chunks, drop_files, fresh, lab, tables
from lakeindex.workloads.mechanics import _MB, _Q6, _Q17, NOW, _changed, _recommend, _versions, per_user, query, rows, settings, values

#: Reports without SQL.
TIMED = {"k01_query_times", "k04_creation_times", "k09_gain_by_chunks", "k13_upkeep_times"}
_TIMES = "base_sec double, index_sec double, gain_pct double, speedup double"


def seconds(df: DataFrame, runs: int = 5) -> float:
    return measures.timed(lambda: df.write.format("noop").mode("overwrite").save(), runs)


def compared(plain: DataFrame, indexed: DataFrame, runs: int = 5) -> tuple[float, float, float, float]:
    a, b = seconds(plain, runs), seconds(indexed, runs)
    return a, b, measures.gain(a, b), measures.speedup(a, b)


@query("k01_query_times")
def k01(spark, sf_dir):
    """Seconds without and with indexes (the mean after a first run that does not count), gains, and the workload's two gains."""
    lab(spark, sf_dir)
    work = {"join": _MB, "range": _Q6, "correlated": _Q17, "micro": next(iter(MICRO.values()))}
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
        out = [(name, *compared(spark.sql(q), rewrite(spark.sql(q)))) for name, q in work.items()]
    whole = measures.workload_gain([(a, b) for _, a, b, *_ in out])
    a, b = sum(r[1] for r in out), sum(r[2] for r in out)
    out += [("all, " + how.replace("_", " "), a, b, pct, a / b) for how, pct in whole.items()]
    return rows(spark, out, f"query string, {_TIMES}")


@query("k04_creation_times")
def k04(spark, sf_dir):
    """Seconds to build a covering index by the number of tasks that sort and write at a time."""
    out = []
    for buckets in (1, 2, 4, 8):
        ix, _ = fresh(spark, sf_dir)
        make = IndexConfig("li", ("l_orderkey",), ("l_partkey", "l_quantity", "l_extendedprice", "l_shipdate"), buckets)
        taken = measures.timed(lambda ix=ix, make=make: ix.create(tables(spark, sf_dir)["lineitem"], make), 1, 0)
        out.append((buckets, taken, int(ix.entry("li").bytes)))
    return rows(spark, out, "tasks int, seconds double, bytes long")


@query("k07_shuffle_bytes", values("query string, moved boolean, moved_with_indexes boolean", ("correlated", True, False), ("join", True, False)))
def k07(spark, sf_dir):
    """Whether exchanges move bytes, before and after."""
    lab(spark, sf_dir)
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
        keyed = {"correlated": _PER_PART, "join": _PER_ORDER}
        out = [(name, measures.shuffle_bytes(spark.sql(q)) > 0, measures.shuffle_bytes(rewrite(spark.sql(q))) > 0) for name, q in keyed.items()]
    return rows(spark, out, "query string, moved boolean, moved_with_indexes boolean")


#: Both keep their keys, so that no last exchange of partial counts hides what the join and the aggregate move.
_PER_PART = "SELECT l_partkey, l_quantity FROM lineitem JOIN part ON p_partkey = l_partkey WHERE l_quantity < (SELECT 0.5 * avg(i.l_quantity) FROM lineitem i WHERE i.l_partkey = p_partkey)"
_PER_ORDER = "SELECT l_orderkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey"


def _lineitem(spark: SparkSession, sf_dir: str, n: int, parts: range, write: Callable[[DataFrame, str], None] | None = None) -> tuple:
    ix, path = fresh(spark, sf_dir)
    li = tables(spark, sf_dir)["lineitem"].select("l_orderkey", "l_quantity", "l_extendedprice")
    (write or (lambda df, p: chunks(df, p, parts, "l_orderkey", n)))(li, path)
    return ix, path, li


def _per_order(df: DataFrame) -> DataFrame:
    return df.groupBy("l_orderkey").agg(F.sum("l_quantity").alias("q"), F.max("l_extendedprice").alias("p"))


_COVER = IndexConfig("li", ("l_orderkey",), ("l_quantity", "l_extendedprice"), 8, True)


@query("k09_gain_by_chunks")
def k09(spark, sf_dir):
    """The gain of one aggregate as its source is cut into more files."""
    out = []
    for n in (1, 8, 64):
        ix, path, _ = _lineitem(spark, sf_dir, n, range(n))
        df = spark.read.parquet(path)
        ix.create(df, _COVER)
        out.append((n, *compared(_per_order(df), rewrite(_per_order(df)), 3)))
    return rows(spark, out, f"chunks int, {_TIMES}")


@query("k12_files_scanned", values("version int, scanned int, dropped int", (1, 0, 1), (2, 0, 0), (4, 0, 1), (6, 2, 1)))
def k12(spark, sf_dir):
    """Files read beside the snapshot chosen for each version, and indexed files whose rows are dropped."""
    from lakeindex import timetravel

    _, lake = _versions(spark, sf_dir)
    got = [(v, timetravel.pick_snapshot(spark, lake, "tt", v)) for v in (1, 2, 4, 6)]
    return rows(spark, [(v, d.scan, d.drop) for v, d in got], "version int, scanned int, dropped int")


@query("k13_upkeep_times")
def k13(spark, sf_dir):
    """Seconds of each mode of upkeep after one file was deleted and two were added."""
    out = []
    for mode in ("quick", "incremental", "full"):
        ix, _, _ = _changed(spark, sf_dir)
        out.append(("refresh", mode, measures.timed(lambda ix=ix, mode=mode: ix.refresh("ev", mode), 1, 0)))
    for mode in ("quick", "full"):
        ix, _, _ = _changed(spark, sf_dir)
        ix.refresh("ev", "incremental")
        out.append(("optimize", mode, measures.timed(lambda ix=ix, mode=mode: ix.optimize("ev", mode), 1, 0)))
    return rows(spark, out, "action string, mode string, seconds double")


@query("k14_workload_gain", values("positive boolean, grows boolean", (True, True)))
def k14(spark, sf_dir):
    """The modelled saving of the recommended indexes; more of them never save less."""
    one, more = (max(r["total_gain_pct"] for r in _recommend(spark, sf_dir, max_indexes=n).collect()) for n in (1, 3))
    return rows(spark, [(one > 0, more >= one)], "positive boolean, grows boolean")


@query("k15_equal_results", values("query string, equal boolean", *[(q, True) for q in ("correlated", "join", "range")]))
def k15(spark, sf_dir):
    lab(spark, sf_dir)
    work = {"correlated": _Q17, "join": _MB, "range": _Q6}
    return rows(spark, [(name, measures.same_rows(spark.sql(q), rewrite(spark.sql(q)))) for name, q in work.items()], "query string, equal boolean")


# --- the arms that experiments compare --------------------------------------------------------------------------


@query("b04_hybrid_scan", NOW)
def b04(spark, sf_dir):
    """A stale index together with the files that it lacks."""
    _, _, df = _changed(spark, sf_dir)
    with settings(spark, lakeindex__hybrid__enabled="true", lakeindex__hybrid__max_append_ratio="10"):
        return rewrite(per_user(df))


@query("b05_fresh_index", NOW)
def b05(spark, sf_dir):
    """The same after its refresh, with no hybrid scan allowed."""
    ix, _, df = _changed(spark, sf_dir)
    ix.refresh("ev", "incremental")
    with settings(spark, lakeindex__hybrid__enabled="false"):
        return rewrite(per_user(df))


@query("b09_zone_maps", _Q6)
def b09(spark, sf_dir):
    """Bounds of files that are arranged by the filtered column."""
    ix, path = fresh(spark, sf_dir)
    tables(spark, sf_dir)["lineitem"].repartitionByRange(8, "l_shipdate").write.parquet(path)
    df = spark.read.parquet(path)
    ix.create(df, IndexConfig("mm", ("l_shipdate",), (), kind="minmax"))
    some = df.where("l_shipdate >= DATE '1996-01-01' AND l_shipdate < DATE '1997-01-01' AND l_quantity < 24")
    return rewrite(some.agg(F.round(F.sum(F.col("l_extendedprice") * F.col("l_discount")), 4).alias("revenue")))


@query("b10_pushed_filters", _Q6)
def b10(spark, sf_dir):
    """Parquet's own pruning on rows in no order: no index."""
    tables(spark, sf_dir)
    return spark.sql(_Q6)
