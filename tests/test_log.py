import random
import threading

import pytest

from lakeindex.config import IndexConfig
from lakeindex.errors import ConcurrentOpAborted, ConfigError, StateError
from lakeindex.oplog import states
from lakeindex.oplog.entry import DataFile, FileEntry, LogEntry
from lakeindex.oplog.store import HadoopStore, OpLog, with_retry


@pytest.fixture
def log(spark, tmp_path):
    return OpLog(HadoopStore(spark), f"file:{tmp_path}/ix")


def draft():
    return LogEntry(0, "create", "", IndexConfig("ix", ("k",), ("v",), 4), data=(DataFile("p", 1, 0, 1, 2, (3,)),), files=(FileEntry(0, "f", 1, 2),))


def step(log, op):
    running = log.begin(op, log.latest() or draft())
    return log.commit(running, running)


def test_entry_round_trip():
    e = draft().but(history=(("create", 2),))
    assert LogEntry.from_json(e.to_json()) == e


@pytest.mark.parametrize("state", states.STATES)
@pytest.mark.parametrize("op", states.TRANSITIONS)
def test_each_operation_starts_from_one_state(state, op):
    if states.TRANSITIONS[op][0] == state:
        assert states.begin(op, state) in states.RUNNING
    else:
        with pytest.raises(StateError):
            states.begin(op, state)


def test_matrix():
    yes = {(a, b) for a, b, ok in states.matrix() if ok}
    change = {"delete", "optimize", "refresh"}
    assert yes == {("create", "create"), ("restore", "restore"), ("vacuum", "vacuum"), *((a, b) for a in change for b in change)}


def test_random_walks_follow_the_diagram(log):
    rng, state = random.Random(1), states.GONE
    for _ in range(40):
        op = rng.choice(list(states.TRANSITIONS))
        start, _, end = states.TRANSITIONS[op]
        if start == state:
            state = step(log, op).state
            assert state == end == log.latest_stable().state
        else:
            with pytest.raises(StateError):
                step(log, op)


@pytest.mark.parametrize("op", states.TRANSITIONS)
def test_cancel_goes_back(op):
    start, running, _ = states.TRANSITIONS[op]
    assert states.cancelled(running) == (states.GONE if op == "vacuum" else start)
    with pytest.raises(StateError):
        states.cancelled(start)


def test_one_of_many_writers_wins(log):
    step(log, "create")
    base, won, lost, gate = log.latest(), [], [], threading.Barrier(6)

    def write(n):
        gate.wait()
        try:
            won.append(log.put(base.but(id=base.id + 1, op="refresh", state="REFRESHING", owner=str(n))))
        except ConcurrentOpAborted:
            lost.append(n)

    threads = [threading.Thread(target=write, args=(n,)) for n in range(6)]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    assert len(won) == 1 and len(lost) == 5
    assert log.latest().owner == won[0].owner


def test_retry_gives_up():
    def fail():
        raise ConcurrentOpAborted("no")

    with pytest.raises(ConcurrentOpAborted):
        with_retry(fail, 2)


def test_configurations_are_checked(spark):
    for bad in (dict(name=""), dict(name="a", indexed=()), dict(name="a", indexed=("k",), included=("k",)), dict(name="a", indexed=("k",), buckets=0)):
        with pytest.raises(ConfigError):
            IndexConfig(**bad)
    schema = spark.createDataFrame([(1, {"a": 1})], "k int, m map<string,int>").schema
    IndexConfig("a", ("k",), ("m",)).check(schema)
    for bad in (IndexConfig("a", ("m",)), IndexConfig("a", ("none",))):
        with pytest.raises(ConfigError):
            bad.check(schema)
