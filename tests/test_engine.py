import datetime as dt
import random
from collections import Counter
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from lakeindex import measures
from lakeindex.advisor import Advisor
from lakeindex.config import ORIGIN, SHADOW, IndexConfig
from lakeindex.errors import ConcurrentOpAborted, ConfigError, LineageRequired, SourceChanged, StateError
from lakeindex.operators import actions
from lakeindex.operators.kinds import KINDS, scan
from lakeindex.plans.session import catalog_of, disable, enable, errors, executed, rewrite
from lakeindex.sources.files import diff, resolve, signature
from lakeindex.workloads.lab import chunks, drop_files, fresh, lab, root, tables


@pytest.fixture
def big_joins(spark):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def events(spark, sf_dir, parts=range(6), **kw):
    ix, path = fresh(spark, sf_dir)
    ev = tables(spark, sf_dir)["events"]
    chunks(ev, path, parts, "event_id", 8)
    ix.create(spark.read.parquet(path), IndexConfig("ev", ("user_id",), ("event_id", "value"), 4, kw.pop("lineage", True), **kw))
    return ix, path, ev


def same(a, b):
    assert Counter(map(tuple, a.collect())) == Counter(map(tuple, b.collect()))


def test_rule_is_transparent(spark, sf_dir, big_joins):
    lab(spark, sf_dir)
    sql = "SELECT o_custkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"
    plain = spark.sql(sql)
    assert measures.exchanges(plain) == 3
    enable(spark)
    try:
        fast = spark.sql(sql)
        assert measures.exchanges(fast) == 1 and "Bucketed: true" in executed(fast)
        same(plain, fast)
        assert not errors(spark)
    finally:
        disable(spark)
    assert measures.exchanges(spark.sql(sql)) == 3


def test_rows_lie_in_their_buckets_sorted(spark, sf_dir):
    ix = lab(spark, sf_dir)
    e = ix.entry("ix_o_ok")
    for f in e.data:
        keys = [r[0] for r in scan(spark, e, [f]).select("o_orderkey").collect()]
        assert keys == sorted(keys)
        assert scan(spark, e, [f]).where(F.pmod(F.hash("o_orderkey"), F.lit(8)) != f.bucket).count() == 0


def test_equality_reads_one_bucket_and_ranges_skip(spark, sf_dir):
    lab(spark, sf_dir)
    n = tables(spark, sf_dir)["lineitem"].count()
    assert measures.skipped(rewrite(spark.sql("SELECT l_quantity FROM lineitem WHERE l_orderkey = 7")), n) > 0.7
    assert measures.skipped(rewrite(spark.sql("SELECT l_quantity FROM lineitem WHERE l_shipdate >= DATE '1996-01-01' AND l_shipdate < DATE '1997-01-01'")), n) > 0.6


@pytest.mark.parametrize(
    ("sql", "index", "why"),
    [
        ("SELECT l_tax FROM lineitem WHERE l_orderkey = 1", "ix_li_ok", "NOT_COVERED"),
        ("SELECT l_quantity FROM lineitem WHERE l_quantity = 1", "ix_li_ok", "NOT_LEADING"),
        ("SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "ix_li_pk", "KEY_MISMATCH"),
        ("SELECT l_quantity FROM lineitem WHERE l_orderkey = 1", "ix_li_ok", "USED"),
        ("SELECT count(*) FROM lineitem JOIN orders ON l_orderkey + 1 = o_orderkey", "ix_li_ok", "NOT_LEADING"),
    ],
)
def test_why(spark, sf_dir, sql, index, why):
    rows = lab(spark, sf_dir).explain(spark.sql(sql)).collect()
    assert why in {r["why"] for r in rows if r["item"].endswith("." + index)}


def test_random_queries_are_the_same_with_indexes(spark, sf_dir):
    lab(spark, sf_dir)
    rng = random.Random(5)
    for _ in range(12):
        cond = rng.choice(["l_orderkey IN (1, 2, 77)", "l_quantity < 20", "l_shipdate > DATE '1999-01-01'", "l_orderkey < 40 OR l_discount = 0.01", "l_returnflag = 'R'"])
        shape = rng.choice(["SELECT l_orderkey, l_quantity FROM lineitem WHERE {}", "SELECT l_orderkey, count(*) FROM lineitem WHERE {} GROUP BY l_orderkey", "SELECT o_custkey, l_quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {}", "SELECT o_orderkey FROM orders LEFT ANTI JOIN (SELECT * FROM lineitem WHERE {}) ON l_orderkey = o_orderkey"])
        df = spark.sql(shape.format(cond))
        same(df, rewrite(df))


@pytest.mark.parametrize("mode", ["full", "incremental", "quick"])
def test_refresh_modes_agree(spark, sf_dir, mode):
    ix, path, ev = events(spark, sf_dir)
    chunks(ev, path, range(6, 8), "event_id", 8)
    drop_files(spark, [f"{path}/chunk=0"])
    before = {f.path for f in ix.entry("ev").data}
    ix.refresh("ev", mode)
    df = spark.read.parquet(path).select("user_id", "event_id", "value")
    same(df.where("user_id > 10"), rewrite(df.where("user_id > 10")))
    e = ix.entry("ev")
    if mode == "quick":
        assert {f.path for f in e.data} == before and len(e.pending_appended) == 2 and len(e.pending_deleted) == 1
    else:
        assert e.signature == signature(resolve(df).files()) or mode == "incremental"
        same(df, ix.read("ev").select("user_id", "event_id", "value"))
        assert {r[0] for r in ix.read("ev").select(ORIGIN).distinct().collect()} <= {f.file_id for f in e.files}


def test_optimize_keeps_rows_and_merges_files(spark, sf_dir):
    ix, path, ev = events(spark, sf_dir)
    chunks(ev, path, range(6, 8), "event_id", 8)
    ix.refresh("ev", "incremental")
    rows = Counter(map(tuple, ix.read("ev").collect()))
    assert actions.fragmentation(ix.entry("ev"))["files_per_bucket"] == 2
    ix.optimize("ev", "quick", threshold=1)
    assert actions.fragmentation(ix.entry("ev"))["files_per_bucket"] == 2
    ix.optimize("ev", "quick")
    assert actions.fragmentation(ix.entry("ev"))["files_per_bucket"] == 1
    assert Counter(map(tuple, ix.read("ev").collect())) == rows
    ix.vacuum("ev", unreferenced_only=True)
    assert Counter(map(tuple, ix.read("ev").collect())) == rows


@pytest.mark.parametrize("step", ["intent", "begin", "run"])
def test_crashes_leave_the_old_snapshot(spark, sf_dir, step):
    ix, path, ev = events(spark, sf_dir)
    log, before = ix.catalog.log("ev"), ix.entry("ev")

    def crash(at):
        if at == step:
            raise RuntimeError("crash")

    with pytest.raises(RuntimeError):
        ix.refresh("ev", "full", watch=crash)
    assert log.latest_stable().data == before.data
    df = spark.read.parquet(path).where("user_id = 3").select("event_id")
    same(df, rewrite(df))
    if step != "intent":
        with pytest.raises(StateError):
            ix.refresh("ev", "full")
        ix.cancel("ev")
    ix.refresh("ev", "full")
    assert ix.entry("ev").state == "ACTIVE"


def test_refresh_and_optimize_side_by_side(spark, sf_dir):
    ix, path, ev = events(spark, sf_dir)
    log = ix.catalog.log("ev")
    last = log.latest()
    one = log.put(last.but(id=last.id + 1, op="refresh", state="REFRESHING"))
    with pytest.raises(ConcurrentOpAborted):
        log.put(last.but(id=last.id + 1, op="optimize", state="OPTIMIZING"))
    log.commit(one, one)
    with pytest.raises(ConcurrentOpAborted):
        log.commit(one, one)


def test_deletes_without_lineage(spark, sf_dir):
    ix, path, ev = events(spark, sf_dir, lineage=False)
    drop_files(spark, [f"{path}/chunk=0"])
    with pytest.raises(LineageRequired):
        ix.refresh("ev", "incremental")
    df = spark.read.parquet(path).where("user_id = 3").select("event_id")
    same(df, rewrite(df))
    assert "NO_LINEAGE" in {r["why"] for r in ix.explain(df).collect()}


def test_schema_change_needs_full_refresh(spark, sf_dir):
    ix, path, ev = events(spark, sf_dir)
    other = spark.read.parquet(path).withColumn("more", F.lit(1))
    other.write.parquet(path + "-new")
    with pytest.raises(SourceChanged):
        ix.refresh("ev", "incremental", df=spark.read.parquet(path + "-new"))


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "left_semi", "left_anti"])
def test_hybrid_joins_move_only_new_rows(spark, sf_dir, how, big_joins):
    ix, path, ev = events(spark, sf_dir)
    chunks(ev, path, range(6, 7), "event_id", 8)
    drop_files(spark, [f"{path}/chunk=1"])
    users = tables(spark, sf_dir)["customer"]
    ix.create(users, IndexConfig("cu", ("c_custkey",), ("c_name",), 4))
    df = spark.read.parquet(path).select("user_id", "event_id").join(users.select("c_custkey", "c_name"), F.col("user_id") == F.col("c_custkey"), how)
    same(df, rewrite(df))
    other = users.select("c_custkey").join(spark.read.parquet(path).select("user_id", "event_id"), F.col("user_id") == F.col("c_custkey"), how)
    same(other, rewrite(other))


def test_odd_keys(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    rows = [(None, 1, None, "ü"), (float("nan"), 2, Decimal("1.50"), ""), (-0.0, 3, Decimal("-2.25"), None), (0.0, 3, Decimal("-2.25"), "x y"), (1.5, None, None, "ü"), (1.5, None, None, "ü")]
    df = spark.createDataFrame(rows, "d double, k int, m decimal(10,2), s string").withColumn("t", F.struct("k", "s")).withColumn("day", F.lit(dt.date(2024, 1, 1)))
    df.write.parquet(path)
    df = spark.read.parquet(path)
    for i, key in enumerate(("d", "k", "m", "s", "t", "day")):
        ix.create(df, IndexConfig(f"i{i}", (key,), tuple(c for c in df.columns if c != key), 3))
    for cond in ("d = 0.0", "k = 3", "m < 0", "s = 'ü'", "s IS NULL", "k IS NULL", "isnan(d)", "day = DATE '2024-01-01'"):
        q = df.where(cond).select("k", "m", "s")
        assert Counter(map(str, q.collect())) == Counter(map(str, rewrite(q).collect())), cond


def test_shadow_day_is_kept_beside_timestamps(spark, sf_dir):
    ix = lab(spark, sf_dir)
    assert SHADOW + "l_shipdate" in ix.read("ix_li_sd").columns
    q = spark.sql("SELECT l_quantity FROM lineitem WHERE DATE '1997-03-05' <= l_shipdate AND l_shipdate <= TIMESTAMP_NTZ '1997-03-07 00:00:00'")
    same(q, rewrite(q))
    assert SHADOW in executed(rewrite(q))


def test_all_files_gone_and_empty_delta(spark, sf_dir):
    ix, path, ev = events(spark, sf_dir, parts=range(2))
    before = ix.entry("ev").data
    ix.refresh("ev", "incremental")
    assert ix.entry("ev").data == before
    e = ix.entry("ev")
    assert not diff(e.files, e.files) and actions.choose_mode(e, diff(e.files, e.files)) == "none"


def test_plans_that_are_no_plain_read_are_refused(spark, sf_dir):
    ix, _ = fresh(spark, sf_dir)
    with pytest.raises(ConfigError):
        ix.create(spark.range(5), IndexConfig("r", ("id",)))


def test_unsafe_kinds_never_drop_rows(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    chunks(tables(spark, sf_dir)["events"], path, range(8), "user_id", 8)
    df = spark.read.parquet(path)
    ix.create(df, IndexConfig("bl", ("user_id", "event_type"), (), kind="bloom", options={"expected": 500}))
    ix.create(df, IndexConfig("mm", ("user_id", "value"), (), kind="minmax"))
    ix.create(df, IndexConfig("lo", ("user_id",), (), 2, kind="locator"))
    for cond in ("user_id = 9", "user_id IN (1, 2)", "user_id = 9 AND value > 50", "user_id = -5", "event_type = 'click' AND user_id = 4", "user_id > 140"):
        q = df.where(cond).select("event_id", "user_id")
        same(q, rewrite(q))
    chunks(tables(spark, sf_dir)["events"].withColumn("event_id", F.col("event_id") + 10**6), path, range(1), "user_id", 8)
    q = spark.read.parquet(path).where("user_id = 8").select("event_id")
    same(q, rewrite(q))


def test_greedy_choice_is_near_the_best(spark, sf_dir):
    tables(spark, sf_dir)
    fresh(spark, sf_dir)
    work = [spark.sql(q) for q in ("SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "SELECT o_totalprice FROM orders WHERE o_custkey = 3", "SELECT user_id, count(*) FROM events GROUP BY user_id")]
    a = Advisor(spark, work)
    items = a.candidates()
    assert len(items) <= 12
    got = a.recommend(3).collect()
    best = a.exhaustive(items, 3, 1 << 60)
    base = a.total([])
    assert base - got[-1]["total_gain_pct"] / 100 * base <= best * 1.25 + 1
    assert a.recommend(3, budget_bytes=1).count() == 0


def test_advisor_needs_no_indexes_to_exist(spark, sf_dir):
    ix, _ = fresh(spark, sf_dir)
    t = tables(spark, sf_dir)
    df = spark.sql("SELECT l_quantity FROM lineitem WHERE l_orderkey = 4")
    r = ix.what_if([df], [(t["lineitem"], IndexConfig("h", ("l_orderkey",), ("l_quantity",)))]).first()
    assert r["after"] < r["before"] and r["indexes"] == ["h"]
    assert ix.list().count() == 0


def test_kinds_describe_themselves():
    assert {k.name for k in KINDS.values()} >= {"covering", "range", "zorder", "locator", "bloom", "minmax", "sketch", "inverted", "view"}


def test_scratch_is_outside_the_given_tables(spark):
    assert "/root/testdata" not in root(spark) and catalog_of(spark).pauses == 0
