"""The report by cores, which runs in one session."""

import time

from lakeindex.workloads import figures, registry
from pyspark.sql import functions as F


def test_gain_by_cores_needs_no_second_session(spark, sf_dir, monkeypatch):
    monkeypatch.setenv("JAVA_HOME", "/nowhere")  # no further JVM can start
    found = registry.queries()["k10_gain_by_cores"](spark, sf_dir).collect()
    assert [(r["cores"], r["buckets"]) for r in found] == [(1, 8), (4, 8)]
    assert all(r["build_sec"] > 0 and r["base_sec"] > 0 and r["index_sec"] > 0 for r in found)


def test_held_slots_leave_the_others(spark):
    there, naps = figures.slots(spark), "java_method('java.lang.Thread', 'sleep', id * 0 + 300L)"
    assert there == 8

    def took():
        start = time.perf_counter()
        assert spark.range(0, 8, 1, 8).select(F.expr(naps).alias("nap")).where("nap is not null").count() == 8
        return time.perf_counter() - start

    took()
    with figures.held(spark, there - 2):
        assert took() >= 4 * 0.3
    with figures.held(spark, 0):
        assert took() < 4 * 0.3
