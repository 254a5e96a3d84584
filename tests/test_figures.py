"""Whole-workload reports: that they leave nothing out. Their seconds are stubbed."""

import threading
from collections import Counter
from functools import partial

from lakeindex.api import Indexes
from lakeindex.config import while_set
from lakeindex.sources.files import resolve
from lakeindex.workloads import figures, lab, registry


def test_hybrid_times_have_every_tuple(spark, sf_dir, monkeypatch):
    timed = []
    monkeypatch.setattr(figures, "seconds", lambda df, runs: timed.append(runs) or 1.0)
    found = registry.queries()["k11_hybrid_times"](spark, sf_dir).collect()
    assert [tuple(r)[:3] for r in found] == list(figures.TUPLES[False])
    assert all(tuple(r)[3:] == (22.0,) * 4 for r in found) and len(timed) == 22 * (1 + 4 * len(found))


def test_large_tables_get_the_large_tuples(spark, sf_dir, monkeypatch):
    assert figures.tuples(spark, sf_dir) == figures.TUPLES[False]
    monkeypatch.setattr(figures, "LARGE", 1_000)
    assert figures.tuples(spark, sf_dir) == figures.TUPLES[True]


def test_csv_copies_are_of_the_tables_that_a_workload_reads(spark, sf_dir, tmp_path, monkeypatch):
    for group in figures.LIMITS:
        sql, found = " ".join(a for a, _ in figures.workload(group).values()), figures.read_by(group)
        assert all((f"FROM {t}" in sql or f"JOIN {t}" in sql) == (t in found) for t in lab.TABLES)
    monkeypatch.setattr(lab, "root", lambda spark: f"file:{tmp_path}")
    monkeypatch.setattr(figures, "_built", {})
    for group in ("ds", "tpch"):
        with figures.arm(spark, sf_dir, group, "csv"):
            assert all(spark.table(t).count() == spark.read.parquet(f"{sf_dir}/{t}.parquet").count() for t in figures.read_by(group))
    made = {p.name for p in next((tmp_path / "copies").iterdir()).iterdir()}
    assert made == {"region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"}


def test_a_changing_tables_indexes_are_built_at_once(spark, sf_dir, monkeypatch):
    """Each build waits until all of its table's, or all of the other tables', have begun: one after another they would wait in vain."""
    together, gates = {"lineitem": threading.Barrier(4), "others": threading.Barrier(6), "refresh": threading.Barrier(4)}, []
    create, refresh = Indexes.create, Indexes.refresh
    wait = lambda what: gates.append(what) or together[what].wait(60)
    monkeypatch.setattr(Indexes, "create", lambda self, df, config, **kw: wait("lineitem" if config.name.startswith("ix_li") else "others") is None or create(self, df, config, **kw))
    monkeypatch.setattr(Indexes, "refresh", lambda self, name, mode: wait("refresh") is None or refresh(self, name, mode))
    monkeypatch.setattr(figures, "seconds", lambda df, runs: 1.0)
    writers, auto = "spark.sql.maxConcurrentOutputFileWriters", "spark.sql.sources.bucketing.autoBucketedScan.enabled"
    before = spark.conf.get(writers), spark.conf.get(auto)
    found = list(figures.arms(spark, sf_dir, ((6, 0, 1), (6, 2, 0))))
    assert found == [(6, 0, 1, *(22.0,) * 4), (6, 2, 0, *(22.0,) * 4)]
    assert gates.count("others") == 6 and gates.count("lineitem") == gates.count("refresh") == 8
    assert (spark.conf.get(writers), spark.conf.get(auto)) == before


def test_indexes_built_and_refreshed_at_once_hold_the_changed_table(spark, sf_dir):
    try:
        ix = figures._others(spark, sf_dir)
        for change in ((6, 2, 1), (8, 0, 2)):
            names, frames = figures._changing(spark, sf_dir, ix, *change)
            figures.together(spark, [partial(ix.refresh, name, "incremental") for name in names])
            for name in names:
                cols = [*ix.entry(name).config.indexed, *ix.entry(name).config.included]
                assert ix.entry(name).state == "ACTIVE" and Counter(map(tuple, ix.read(name).select(*cols).collect())) == Counter(map(tuple, frames["lineitem"].select(*cols).collect()))
                origin = {f.file_id: int(f.path.split("chunk=")[1].split("/")[0]) for f in ix.entry(name).files}
                if "l_orderkey" in cols:
                    assert all(origin[r["__origin"]] == r["l_orderkey"] % sum(change[:2]) for r in ix.read(name).collect())
    finally:
        lab.tables(spark, sf_dir)
        lab.use(spark, sf_dir)


def test_a_setting_lasts_as_long_as_any_thread_wants_it(spark):
    key = "spark.sql.maxConcurrentOutputFileWriters"
    before = spark.conf.get(key)
    one, two = while_set(spark, key, 3), while_set(spark, key, 5)
    one.__enter__(), two.__enter__()
    assert spark.conf.get(key) == "5"
    one.__exit__(None, None, None)
    assert spark.conf.get(key) == "5"
    two.__exit__(None, None, None)
    assert spark.conf.get(key) == before


def test_files_of_rows_are_told_without_a_pattern_per_row(spark, tmp_path):
    for folder, plain in (("a=1", True), ("b c%d ä", False)):
        path = str(tmp_path / folder)
        for k in range(3):
            spark.range(k * 10, k * 10 + 10).coalesce(1).write.parquet(f"{path}/k={k}")
        source = resolve(spark.read.parquet(path))
        files = source.files()
        df = source.with_origin(files)
        assert ("regexp_replace" not in df._jdf.queryExecution().optimizedPlan().toString()) == plain
        ids = {f.file_id: int(f.path.split("/k=")[1].split("/")[0]) for f in files}
        rows = df.collect()
        assert len(rows) == 30 and all(ids[r["__origin"]] == r["id"] // 10 == r["k"] for r in rows)
