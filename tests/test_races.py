"""Operations that meet: at each step of one, another begins and ends. One commit wins, the other aborts, no row is lost."""

import threading
import time
from collections import Counter

import pytest
from pyspark.sql import functions as F

from lakeindex.config import IndexConfig
from lakeindex.errors import ConcurrentOpAborted, IndexError_, StateError
from lakeindex.operators.actions import generations
from lakeindex.oplog.entry import DataFile, FileEntry, LogEntry
from lakeindex.plans import rules
from lakeindex.plans.session import Catalog, catalog_of, failed, rewrite
from lakeindex.sources.files import FileDelta, Source, diff, resolve, signature
from lakeindex.workloads.lab import chunks, drop_files, fresh, tables

CHANGES = ("refresh", "optimize", "delete")


def made(spark, sf_dir, parts=range(4)):
    ix, path = fresh(spark, sf_dir)
    ev = tables(spark, sf_dir)["events"]
    chunks(ev, path, parts, "event_id", 8)
    ix.create(spark.read.parquet(path), IndexConfig("ev", ("user_id",), ("event_id", "value"), 4, True))
    chunks(ev, path, range(parts.stop, parts.stop + 1), "event_id", 8)
    return ix, path


def do(ix, op, **kw):
    with ix.catalog.paused():
        from lakeindex.operators import actions

        call = {"refresh": lambda: actions.refresh(ix.spark, ix.catalog.log("ev"), "incremental", **kw), "optimize": lambda: actions.optimize(ix.spark, ix.catalog.log("ev"), "full", **kw), "delete": lambda: actions.delete(ix.spark, ix.catalog.log("ev"), **kw), "clear": lambda: actions.vacuum(ix.spark, ix.catalog.log("ev"), True, **kw)}
        return call[op]()


@pytest.mark.parametrize("step", ["intent", "begin", "run"])
@pytest.mark.parametrize("first", [*CHANGES, "clear"])
@pytest.mark.parametrize("second", CHANGES)
def test_one_of_two_wins_at_every_step(spark, sf_dir, first, second, step):
    ix, path = made(spark, sf_dir)
    outcome = []

    def between(at):
        if at == step:
            try:
                do(ix, second)
                outcome.append("committed")
            except (ConcurrentOpAborted, StateError) as e:
                outcome.append(type(e).__name__)

    try:
        do(ix, first, watch=between)
        outcome.append("committed")
    except IndexError_ as e:
        outcome.append(type(e).__name__)
    # before its first record the first one loses, after it the second one does
    assert outcome == (["committed", "ConcurrentOpAborted"] if step == "intent" else ["StateError", "committed"])
    ix.catalog.forget()
    log = ix.catalog.log("ev")
    winner = second if step == "intent" else first
    assert [e.op for e in log.entries()] == ["create"] * 2 + ["optimize" if winner == "clear" else winner] * 2
    df = spark.read.parquet(path).select("user_id", "event_id", "value")
    if winner == "delete":
        ix.restore("ev")
    want = df if winner == "refresh" else df.where("event_id % 8 < 4")
    assert Counter(map(tuple, ix.read("ev").select("user_id", "event_id", "value").collect())) == Counter(map(tuple, want.collect()))
    q = df.where("user_id = 3")
    assert Counter(map(tuple, rewrite(q).collect())) == Counter(map(tuple, q.collect()))


def test_two_creates(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    df = tables(spark, sf_dir)["events"]
    config, outcome = IndexConfig("ev", ("user_id",), ("value",), 2), []

    def between(at):
        if at == "intent":
            ix.create(df, config)

    try:
        ix.create(df, config, watch=between)
    except ConcurrentOpAborted:
        outcome.append("aborted")
    assert outcome == ["aborted"] and ix.read("ev").count() == df.count()
    ix.delete("ev")
    ix.vacuum("ev")
    ix.create(df, config)
    assert ix.read("ev").count() == df.count()
    with pytest.raises(StateError):
        ix.create(df, config)


def test_cancelled_vacuum_goes_to_its_end(spark, sf_dir):
    from lakeindex.operators import actions

    ix, path = made(spark, sf_dir)
    ix.delete("ev")
    log = ix.catalog.log("ev")

    def crash(at):
        if at == "run":
            raise RuntimeError("crash")

    with pytest.raises(RuntimeError):
        actions.vacuum(spark, log, watch=crash)
    assert ix.cancel("ev").state == "DOES_NOT_EXIST"
    with pytest.raises(StateError):
        ix.restore("ev")
    assert not [x for x in log.store.names(log.folder) if x.startswith("gen=")]
    q = spark.read.parquet(path).where("user_id = 3").select("event_id")
    assert rewrite(q).count() == q.count()
    ix.create(spark.read.parquet(path), IndexConfig("ev", ("user_id",), ("event_id",), 2))
    assert ix.read("ev").count() == spark.read.parquet(path).count()


def test_other_writers_are_seen(spark, sf_dir):
    """A session's catalog plans by the newest records, also those that another process has written."""
    ix, path = made(spark, sf_dir)
    q = spark.read.parquet(path).where("user_id = 3").select("event_id")
    ix.catalog.visible()
    other = Catalog(spark)
    from lakeindex.operators import actions

    assert rewrite(q).count() == q.count()
    with ix.catalog.paused():  # as another process: nothing here is told
        actions.delete(spark, other.log("ev"))
        actions.vacuum(spark, other.log("ev"))
    assert rewrite(q).count() == q.count() and not catalog_of(spark).visible()
    with ix.catalog.paused():
        actions.create(spark, other.log("ev"), spark.read.parquet(path), IndexConfig("ev", ("user_id",), ("event_id",), 2))
    assert "gen=" in rewrite(q)._jdf.queryExecution().executedPlan().toString() or catalog_of(spark).visible()
    assert rewrite(q).count() == q.count() and not failed


def test_clearing_spares_snapshots_of_versions(spark, sf_dir):
    from lakeindex import timetravel
    from lakeindex.workloads.mechanics import _versions

    ix, lake = _versions(spark, sf_dir)
    before = {e.id for e in timetravel.snapshots(spark, "tt")}
    assert len(before) > 1
    ix.vacuum("tt", unreferenced_only=True)
    assert {e.id for e in timetravel.snapshots(spark, "tt")} >= before
    ix.vacuum("tt", unreferenced_only=True, keep_versions=False)
    left = timetravel.snapshots(spark, "tt")
    log = ix.catalog.log("tt")
    assert left and set(log.store.names(log.folder)) - {"_oplog"} == generations(log, log.latest())
    assert all(generations(log, e) <= generations(log, log.latest()) for e in left)
    assert timetravel.read_version(spark, lake, "tt", 2).count() == lake.read(2).count()


# --- long listings ----------------------------------------------------------------------------------------------


def test_record_and_diff_of_many_files():
    """20,000 source files and 200 index files: the record stays small, and a fresh index is told by its signature alone."""
    files = tuple(FileEntry(i, f"file:/lake/lineitem/part-{i:08d}.parquet", 1000 + i, 1_700_000_000_000) for i in range(20_000))
    data = tuple(DataFile(f"file:/sys/gen=1/part-{b:05d}_{b:05d}.parquet", 10_000, b, 1, 5000, (0, 19_999), (("k", 0.0, 1e6),)) for b in range(200))
    e = LogEntry(2, "create", "ACTIVE", IndexConfig("ix", ("k",), ("v",), 200, True), data=data, files=files, signature=signature(files), roots=("file:/lake/lineitem",))
    text = e.to_json()
    assert len(text) < 10 << 20 and LogEntry.from_json(text) == e
    listed = tuple((f.path, f.size, f.mtime) for f in files)
    leaf = rules.Leaf(0, 0, "parquet", e.roots, {}, {}, set(), [], False, None, listed)
    start = time.perf_counter()
    assert leaf.signature == e.signature
    assert time.perf_counter() - start < 1
    now = Source(None, "parquet", e.roots, None, {}, listed[1:]).files(files)
    assert diff(files, now) == FileDelta((), files[:1])
    assert all(f.may_hold([0]) for f in data) and not any(f.may_hold([20_000, 30_000]) for f in data)


def test_ids_without_moving_rows(spark, sf_dir, monkeypatch):
    from lakeindex.sources import files as f_

    ix, path = made(spark, sf_dir)
    source = resolve(spark.read.parquet(path))
    whole = Counter(map(tuple, source.with_origin(source.files()).select("event_id", "__origin").collect()))
    assert "Exchange hashpartitioning" not in source.with_origin(source.files())._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(f_, "BROADCAST", 1)
    assert Counter(map(tuple, source.with_origin(source.files()).select("event_id", "__origin").collect())) == whole


def test_deletes_rewrite_only_files_that_may_hold_them(spark, sf_dir):
    ix, path = made(spark, sf_dir)
    ix.refresh("ev", "incremental")
    new = max(f.generation for f in ix.entry("ev").data)
    kept = {f.path for f in ix.entry("ev").data if f.generation < new}
    drop_files(spark, [f"{path}/chunk=4"])
    ix.refresh("ev", "incremental")
    assert kept <= {f.path for f in ix.entry("ev").data}
    df = spark.read.parquet(path)
    assert Counter(map(tuple, ix.read("ev").select("event_id").collect())) == Counter(map(tuple, df.select("event_id").collect()))


def test_seeks_name_a_bounded_number_of_files(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    chunks(tables(spark, sf_dir)["events"], path, range(8), "event_id", 8)
    df = spark.read.parquet(path)
    ix.create(df, IndexConfig("bl", ("user_id",), (), kind="bloom", options={"expected": 500}))
    ix.create(df, IndexConfig("lo", ("user_id",), (), 2, kind="locator"))
    q = df.where("user_id = 9").select("event_id")
    want = Counter(map(tuple, q.collect()))
    spark.conf.set("lakeindex.seek.max_files", "2")
    try:
        assert rules.bloom_files(spark, ix.entry("bl"), "user_id", ["'9'"]) is None
        assert Counter(map(tuple, rewrite(q).collect())) == want
    finally:
        spark.conf.unset("lakeindex.seek.max_files")
    assert rules.bloom_files(spark, ix.entry("bl"), "user_id", ["'no such user'", "cast(NULL as string)"]) is not None


def test_ranker_answers_no_index_beyond_break_even(spark, sf_dir):
    ix, _ = fresh(spark, sf_dir)
    li = tables(spark, sf_dir)["lineitem"]
    ix.create(li, IndexConfig("r", ("l_quantity",), tuple(c for c in li.columns if c != "l_quantity"), 8, kind="range"))
    few, all_ = li.where("l_quantity < 3").select("l_orderkey", "l_quantity"), li.where("l_quantity < 1000").select("l_orderkey", "l_quantity")
    whys = lambda q: {r["why"] for r in ix.explain(q).collect()}
    assert "USED" in whys(few) and "USED" not in whys(all_)
    assert few.count() == rewrite(few).count() and all_.count() == rewrite(all_).count()


def test_many_writers_of_one_record(spark, sf_dir):
    ix, path = made(spark, sf_dir)
    gate, done = threading.Barrier(3), []

    def run():
        gate.wait()
        try:
            do(ix, "refresh")
            done.append("committed")
        except IndexError_ as e:
            done.append(type(e).__name__)

    threads = [threading.Thread(target=run) for _ in range(3)]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    assert done.count("committed") == 1
    assert ix.read("ev").agg(F.countDistinct("event_id")).first()[0] == ix.read("ev").count() == spark.read.parquet(path).count()
