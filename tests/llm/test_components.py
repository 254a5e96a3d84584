"""Components in one task and by rounds, and the stages that they take."""

import random
import uuid

import pytest
from lakeindex.llm import common


def brute(edges):
    up = {}

    def root(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        if a is not None and b is not None and a != b:
            x, y = root(a), root(b)
            up[max(x, y)] = min(x, y)
    return {x: root(x) for x in up}


def graphs():
    rng = random.Random(5)
    yield []
    yield [(None, 1), (2, None), (3, 3)]
    yield [(-(2**63), 2**63 - 1), (2**63 - 1, 0), (4, 4), (-1, 7), (7, -1), (None, 7)]
    yield [(999, i) for i in range(40)] + [(1000 + i, 2000 - i) for i in range(40)]
    yield [(rng.randrange(-300, 300), rng.randrange(-300, 300)) for _ in range(280)]


@pytest.mark.parametrize("local", [0, 30, common.LOCAL])
def test_components_in_one_task_and_by_rounds(spark, monkeypatch, local):
    monkeypatch.setattr(common, "LOCAL", local)
    for edges in graphs():
        found = common.components(spark.createDataFrame(edges, "a long, b long")).collect()
        assert len(found) == len({r["node"] for r in found})
        assert {r["node"]: r["component"] for r in found} == brute(edges)


def stages(spark, do):
    group = uuid.uuid4().hex
    spark.sparkContext.setJobGroup(group, "counted")
    try:
        do()
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    tracker = spark.sparkContext.statusTracker()
    return len({s for j in tracker.getJobIdsForGroup(group) for s in tracker.getJobInfo(j).stageIds})


def test_components_of_a_small_graph_take_few_stages(spark):
    chain = spark.range(500).selectExpr("id as a", "id + 1 as b")
    assert stages(spark, lambda: common.components(chain).collect()) <= 12
