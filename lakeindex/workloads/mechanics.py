"""One query for each method: it does the work on scratch copies and returns rows that plain SQL over the given tables gives too."""

from __future__ import annotations

import contextlib
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex import measures, timetravel
from lakeindex.advisor import Advisor
from lakeindex.api import Indexes, sql_command
from lakeindex.config import ORIGIN, IndexConfig
from lakeindex.errors import ConcurrentOpAborted, IndexError_, LineageRequired, StateError
from lakeindex.functions import bloom_positions, bloom_size
from lakeindex.operators import actions
from lakeindex.operators.kinds import KINDS, Range
from lakeindex.oplog import states
from lakeindex.oplog.store import OpLog
from lakeindex.plans.rules import bloom_hits, words_files
from lakeindex.plans.session import disable, enable, hint_indexes, is_enabled, rewrite
from lakeindex.sources.files import diff, diff_frames, resolve, signature
from lakeindex.sources.versioned import VersionedLake
from lakeindex.streaming import Policy, maintain
from lakeindex.workloads import lab as lab_
from lakeindex.workloads.lab import Query, chunks, data_files, drop_files, fresh, lab, stored, tables

QUERIES: dict[str, tuple[Query, str | None]] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f, sql
        return f

    return add


def rows(spark: SparkSession, values: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(values, schema)


def values(schema: str, *lines: tuple) -> str:
    """SQL for literal rows."""
    names = ", ".join(x.split()[0] for x in schema.split(", "))
    show = lambda v: "NULL" if v is None else str(v).lower() if isinstance(v, bool) else str(v) if isinstance(v, int | float) else f"'{v}'"
    kinds = {"long": "BIGINT", "int": "INT", "string": "VARCHAR", "boolean": "BOOLEAN", "double": "DOUBLE"}
    casts = ", ".join(f"CAST({x.split()[0]} AS {kinds[x.split()[1]]}) AS {x.split()[0]}" for x in schema.split(", "))
    return f"SELECT {casts} FROM (VALUES {', '.join('(' + ', '.join(map(show, r)) + ')' for r in lines)}) AS t({names})"


@contextlib.contextmanager
def settings(spark: SparkSession, **kw: str) -> Iterator[None]:
    before = {k: spark.conf.get(k.replace("__", "."), None) for k in kw}
    for k, v in kw.items():
        spark.conf.set(k.replace("__", "."), v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k.replace("__", ".")) if v is None else spark.conf.set(k.replace("__", "."), v)


def copy(spark: SparkSession, sf_dir: str, table: str, key: str, n: int, parts: range) -> tuple[Indexes, str, DataFrame]:
    """A chunked copy of a table (some of its parts), an empty namespace, and a read of the copy."""
    ix, path = fresh(spark, sf_dir)
    chunks(tables(spark, sf_dir)[table], path, parts, key, n)
    return ix, path, spark.read.parquet(path)


EV = dict(keys=("user_id",), payload=("event_id", "event_type", "value"))


def events(spark: SparkSession, sf_dir: str, n: int = 8, parts: range = range(8), lineage: bool = True, **kw: object) -> tuple[Indexes, str, DataFrame]:
    ix, path, df = copy(spark, sf_dir, "events", "event_id", n, parts)
    ix.create(df, IndexConfig("ev", EV["keys"], EV["payload"], 4, lineage, **kw))  # type: ignore[arg-type]
    return ix, path, df


PER_USER = "SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM {} GROUP BY user_id"


def per_user(df: DataFrame) -> DataFrame:
    return df.groupBy("user_id").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


# --- structures -------------------------------------------------------------------------------------------------


@query("s01_covering", "SELECT o_orderkey, o_custkey, o_totalprice, o_orderstatus FROM orders")
def s01(spark, sf_dir):
    return lab(spark, sf_dir).read("ix_o_ok").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderstatus")


@query("s02_unsorted", "SELECT user_id, event_id, value FROM events WHERE user_id = 9")
def s02(spark, sf_dir):
    ix, _, df = copy(spark, sf_dir, "events", "event_id", 4, range(4))
    ix.create(df, IndexConfig("u", ("user_id",), ("event_id", "value"), 4, sort=False))
    return rewrite(df.where("user_id = 9").select("user_id", "event_id", "value"))


@query("s03_lineage", "SELECT event_id % 8 AS chunk, count(*) AS n FROM events GROUP BY event_id % 8")
def s03(spark, sf_dir):
    ix, _, _ = events(spark, sf_dir)
    return ix.read("ev").groupBy((F.col("event_id") % 8).alias("chunk"), ORIGIN).agg(F.count("*").alias("n")).drop(ORIGIN)


def _locator(spark, sf_dir, **options):
    ix, path, df = copy(spark, sf_dir, "events", "event_id", 8, range(8))
    ix.create(df, IndexConfig("loc", ("user_id",), (), 4, kind="locator", options=options))
    return ix, path, df


@query("s04_locator_file", "SELECT user_id, count(DISTINCT event_id % 8) AS places FROM events GROUP BY user_id")
def s04(spark, sf_dir):
    return _locator(spark, sf_dir)[0].read("loc").groupBy("user_id").agg(F.countDistinct("place").alias("places"))


@query("s05_locator_folder", "SELECT user_id, event_id % 8 AS chunk FROM events GROUP BY user_id, event_id % 8")
def s05(spark, sf_dir):
    return _locator(spark, sf_dir, grain="folder")[0].read("loc").select("user_id", F.regexp_extract("place", r"chunk=(\d+)$", 1).cast("long").alias("chunk")).distinct()


@query("s06_locator_block", "SELECT user_id, event_id // 1000 AS block FROM events GROUP BY user_id, event_id // 1000")
def s06(spark, sf_dir):
    ix, _ = fresh(spark, sf_dir)
    ix.create(tables(spark, sf_dir)["events"], IndexConfig("blk", ("user_id",), (), 4, kind="locator", options={"grain": "block", "block_rows": 1000}))
    return ix.read("blk").select("user_id", "block").distinct()


@query("s07_bloom", "SELECT user_id, CAST(0 AS BIGINT) AS missed FROM events GROUP BY user_id")
def s07(spark, sf_dir):
    """Every user is looked up in the filter of the file that holds them: none may be missed."""
    ix, _, df = copy(spark, sf_dir, "events", "user_id", 8, range(8))
    ix.create(df, IndexConfig("bl", ("user_id",), (), kind="bloom", options={"expected": 1000}))
    e = ix.entry("bl")
    places = rows(spark, [(int(f.path.split("chunk=")[1].split("/")[0]), f.file_id) for f in e.files], f"chunk int, {ORIGIN} long")
    at = F.explode(bloom_positions(F.col("user_id").cast("string"), *bloom_size(1000, 0.01)))
    asked = df.select("user_id", "chunk").distinct().join(F.broadcast(places), "chunk").select("user_id", ORIGIN, at.alias("at"))
    asked = asked.select("user_id", ORIGIN, F.expr("bitmap_bucket_number(at + 1)").alias("part"), F.expr("bitmap_bit_position(at + 1)").alias("bit"))
    byte = F.expr("CAST(conv(hex(substring(bits, CAST(bit DIV 8 + 1 AS INT), 1)), 16, 10) AS INT)")
    unset = F.coalesce(F.expr("(byte >> CAST(bit % 8 AS INT)) & 1"), F.lit(0)) == 0
    probed = asked.join(ix.read("bl"), [ORIGIN, "part"], "left").withColumn("byte", byte)
    return probed.groupBy("user_id").agg(F.max(unset.cast("long")).alias("missed"))


@query("s08_minmax", "SELECT event_id % 8 AS chunk, min(value) AS lo, max(value) AS hi, count(*) AS n FROM events GROUP BY event_id % 8")
def s08(spark, sf_dir):
    ix, _, df = copy(spark, sf_dir, "events", "event_id", 8, range(8))
    ix.create(df, IndexConfig("mm", ("event_id", "value"), (), kind="minmax"))
    return ix.read("mm").select((F.col("min_event_id") % 8).alias("chunk"), F.col("min_value").alias("lo"), F.col("max_value").alias("hi"), F.col("rows").alias("n"))


@query("s09_zorder", "SELECT count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders WHERE o_custkey < 100 AND o_totalprice < 50000")
def s09(spark, sf_dir):
    ix, _ = fresh(spark, sf_dir)
    orders = tables(spark, sf_dir)["orders"]
    ix.create(orders, IndexConfig("z", ("o_custkey", "o_totalprice"), (), 8, kind="zorder"))
    return rewrite(orders.where("o_custkey < 100 AND o_totalprice < 50000").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total")))


@query("s10_sketch", "SELECT event_id % 8 AS chunk, true AS close, count(*) AS n FROM events GROUP BY event_id % 8")
def s10(spark, sf_dir):
    ix, _, df = copy(spark, sf_dir, "events", "event_id", 8, range(8))
    ix.create(df, IndexConfig("sk", ("user_id", "value"), (), kind="sketch"))
    exact = ix.entry("sk").files
    chunk = rows(spark, [(f.file_id, int(f.path.split("chunk=")[1].split("/")[0])) for f in exact], f"{ORIGIN} long, chunk long")
    users = df.groupBy(F.col("chunk").cast("long").alias("chunk")).agg(F.countDistinct("user_id").alias("u"))
    est = ix.read("sk").join(chunk, ORIGIN).join(users, "chunk")
    return est.select("chunk", (F.abs(F.hll_sketch_estimate("hll_user_id") - F.col("u")) <= F.ceil(0.1 * F.col("u"))).alias("close"), F.col("rows").alias("n"))


_WORD = r"[^\p{L}\p{N}]+"


@query("s11_inverted", f"SELECT token, count(*) AS docs FROM (SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '{_WORD}')) AS token FROM documents) WHERE token IN ('licensed', 'mit', 'reserved') GROUP BY token")
def s11(spark, sf_dir):
    ix, _ = fresh(spark, sf_dir)
    ix.create(tables(spark, sf_dir)["documents"], IndexConfig("inv", ("text",), ("doc_id",), 4, kind="inverted"))
    return ix.read("inv").where(F.col("token").isin("licensed", "mit", "reserved")).groupBy("token").agg(F.countDistinct("doc_id").alias("docs"))


_VIEW = "SELECT o_custkey, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY o_custkey"


@query("s12_view", f"SELECT c_mktsegment, sum(n)::BIGINT AS n FROM customer JOIN ({_VIEW}) v ON c_custkey = o_custkey GROUP BY c_mktsegment")
def s12(spark, sf_dir):
    tables(spark, sf_dir)
    ix, _ = fresh(spark, sf_dir)
    ix.create_view("v", _VIEW, ["o_custkey"], 4)
    return rewrite(spark.sql(f"SELECT c_mktsegment, sum(n) AS n FROM customer JOIN ({_VIEW}) v ON c_custkey = o_custkey GROUP BY c_mktsegment"))


class Descending(Range):
    """A user's own kind: a range layout in descending key order."""

    name = "descending"

    def write(self, rows_, config, path):
        keys = [F.col(c).desc() for c in config.indexed]
        rows_.repartitionByRange(config.buckets, *keys).sortWithinPartitions(*keys).write.mode("append").parquet(path)


@query("s13_own_kind", "SELECT count(*) AS n FROM orders WHERE o_totalprice > 100000")
def s13(spark, sf_dir):
    KINDS.setdefault("descending", Descending())
    ix, _ = fresh(spark, sf_dir)
    orders = tables(spark, sf_dir)["orders"]
    ix.create(orders, IndexConfig("d", ("o_totalprice",), (), 4, kind="descending"))
    return rewrite(orders.where("o_totalprice > 100000").agg(F.count("*").alias("n")))


@query("s14_range", "SELECT count(*) AS n FROM orders WHERE o_orderdate >= DATE '1998-01-01' AND o_orderdate < DATE '1998-03-01'")
def s14(spark, sf_dir):
    return lab_.run(spark, sf_dir, "SELECT count(*) AS n FROM orders WHERE o_orderdate >= DATE '1998-01-01' AND o_orderdate < DATE '1998-03-01'")


# --- lifecycle --------------------------------------------------------------------------------------------------


def _life(spark, sf_dir, *steps):
    ix, _, _ = events(spark, sf_dir, lineage=False)
    for step in steps:
        step(ix)
    return ix


HISTORY = "id int, op string, state string"


def _history(ix):
    return ix.history("ev").select("id", "op", "state")


CREATED = ((1, "create", "CREATING"), (2, "create", "ACTIVE"))


@query("a01_create", values(HISTORY, *CREATED))
def a01(spark, sf_dir):
    return _history(_life(spark, sf_dir))


@query("a02_delete", values(HISTORY, *CREATED, (3, "delete", "DELETING"), (4, "delete", "DELETED")))
def a02(spark, sf_dir):
    return _history(_life(spark, sf_dir, lambda ix: ix.delete("ev")))


@query("a03_restore", PER_USER.format("events"))
def a03(spark, sf_dir):
    ix, path, df = events(spark, sf_dir)
    ix.delete("ev")
    ix.restore("ev")
    return rewrite(per_user(df))


@query("a04_vacuum", "SELECT 'DOES_NOT_EXIST' AS state, CAST(0 AS BIGINT) AS folders, count(*) AS n FROM events")
def a04(spark, sf_dir):
    """Nothing is left of the index, and queries answer from the source."""
    ix, _, df = events(spark, sf_dir, lineage=False)
    ix.delete("ev")
    ix.vacuum("ev")
    left = [x for x in ix.catalog.store.names(ix.catalog.log("ev").folder) if x.startswith("gen=")]
    return rewrite(df.agg(F.count("*").alias("n"))).select(F.lit(ix.entry("ev").state).alias("state"), F.lit(len(left)).cast("long").alias("folders"), "n")


def _by_generation(ix):
    """Rows and index files of each generation, as the record has them."""
    return ix.describe("ev").groupBy().agg(F.sum("rows").alias("n"), F.countDistinct("generation").alias("generations"))


@query("a05_refresh", PER_USER.format("events"))
def a05(spark, sf_dir):
    """The index's own rows after parts were added and it was refreshed in full."""
    ix, path, _ = events(spark, sf_dir, parts=range(6), lineage=False)
    chunks(tables(spark, sf_dir)["events"], path, range(6, 8), "event_id", 8)
    ix.refresh("ev", "full")
    return per_user(ix.read("ev"))


@query("a06_optimize", "SELECT count(*) AS n, CAST(1 AS BIGINT) AS generations FROM events")
def a06(spark, sf_dir):
    """Two generations become one, with all rows."""
    ix, path, _ = events(spark, sf_dir, parts=range(6))
    chunks(tables(spark, sf_dir)["events"], path, range(6, 8), "event_id", 8)
    ix.refresh("ev", "incremental")
    ix.optimize("ev", "full")
    return _by_generation(ix)


def _stuck(ix, op):
    log = ix.catalog.log("ev")
    log.begin(op, log.latest())


@query("a07_cancel", PER_USER.format("events"))
def a07(spark, sf_dir):
    """A refresh that got stuck is cancelled; the next one brings the index up to date."""
    ix, path, _ = events(spark, sf_dir, parts=range(6))
    chunks(tables(spark, sf_dir)["events"], path, range(6, 8), "event_id", 8)
    _stuck(ix, "refresh")
    ix.cancel("ev")
    ix.refresh("ev", "incremental")
    return per_user(ix.read("ev"))


@query("a08_list", "SELECT * FROM (VALUES ('ix_o_ck', 'covering', 'ACTIVE', 8), ('ix_o_ok', 'covering', 'ACTIVE', 8), ('ix_o_od', 'range', 'ACTIVE', 8)) t(name, kind, state, buckets)")
def a08(spark, sf_dir):
    return lab(spark, sf_dir).list().where("name LIKE 'ix_o_%'").select("name", "kind", "state", "buckets")


@query("a09_explain", values("item string, before string, after string", ("exchanges", "2", "0")))
def a09(spark, sf_dir):
    ix = lab(spark, sf_dir)
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
        return stored(ix.explain(spark.sql("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey")).where("item = 'exchanges'").select("item", "before", "after"))


def _what_if(spark, sf_dir):
    t = tables(spark, sf_dir)
    ix, _ = fresh(spark, sf_dir)
    join = spark.sql("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
    return ix.what_if([join], [(t["lineitem"], IndexConfig("hl", ("l_orderkey",))), (t["orders"], IndexConfig("ho", ("o_orderkey",)))])


@query("a10_what_if", values("query int, better boolean, used long", (0, True, 2)))
def a10(spark, sf_dir):
    return _what_if(spark, sf_dir).select("query", (F.col("gain_pct") > 20).alias("better"), F.size("indexes").cast("long").alias("used"))


def _recommend(spark, sf_dir, **kw):
    tables(spark, sf_dir)
    ix, _ = fresh(spark, sf_dir)
    work = [spark.sql(q) for q in ("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "SELECT value FROM events WHERE user_id = 3")]
    return ix.recommend(work, **kw)


@query("a11_recommend", values("name string", ("events_user_id",), ("lineitem_l_orderkey",), ("orders_o_orderkey",)))
def a11(spark, sf_dir):
    return _recommend(spark, sf_dir).select("name")


@query("a12_enable", values("step string, active boolean", ("before", False), ("enabled", True), ("disabled", False)))
def a12(spark, sf_dir):
    was = is_enabled(spark)
    disable(spark)
    seen = [("before", is_enabled(spark))]
    enable(spark)
    seen.append(("enabled", is_enabled(spark)))
    disable(spark)
    seen.append(("disabled", is_enabled(spark)))
    if was:
        enable(spark)
    return rows(spark, seen, "step string, active boolean")


@query("a13_hints", values("hint string, exchanges long", ("ix_li_ok,ix_o_ok", 0), ("ix_o_ck", 2)))
def a13(spark, sf_dir):
    lab(spark, sf_dir)
    out = []
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
        for names in (["ix_li_ok", "ix_o_ok"], ["ix_o_ck"]):
            with hint_indexes(spark, names):
                out.append((",".join(names), measures.exchanges(rewrite(spark.sql("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey")))))
    return rows(spark, out, "hint string, exchanges long")


@query("a14_warm", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def a14(spark, sf_dir):
    warm = lab(spark, sf_dir).warm("ix_o_ck", ["o_custkey"])
    try:
        return stored(warm.groupBy("o_custkey").agg(F.count("*").alias("n")))
    finally:
        warm.unpersist()


@query("a15_visible_by_default", "SELECT event_id, value FROM events WHERE user_id = 11")
def a15(spark, sf_dir):
    _, _, df = events(spark, sf_dir)
    return rewrite(df.where("user_id = 11").select("event_id", "value"))


@query("a16_sql_commands", values("name string, state string", ("sq", "DELETED")))
def a16(spark, sf_dir):
    ix, _, df = copy(spark, sf_dir, "events", "event_id", 4, range(4))
    df.createOrReplaceTempView("events_copy")
    sql_command(spark, "CREATE INDEX sq ON events_copy (user_id) INCLUDE (event_id, value) BUCKETS 4 LINEAGE")
    sql_command(spark, "REFRESH INDEX sq INCREMENTAL")
    sql_command(spark, "OPTIMIZE INDEX sq FULL")
    return sql_command(spark, "DROP INDEX sq").select("name", "state")


# --- log --------------------------------------------------------------------------------------------------------


@query("c01_intent", values("op string, n long", ("create", 1), ("delete", 1)))
def c01(spark, sf_dir):
    ix = _life(spark, sf_dir, lambda ix: ix.delete("ev"))
    return rows(spark, [(x["op"], 1) for x in ix.catalog.log("ev").intents()], "op string, n long")


_STABLE_OPS = [(s, op, states.TRANSITIONS[op][0] == s) for s in states.STABLE for op in states.TRANSITIONS]


@query("c02_validate", values("state string, op string, ok boolean", *_STABLE_OPS))
def c02(spark, sf_dir):
    out = []
    for s, op, _ in _STABLE_OPS:
        try:
            states.begin(op, s)
            out.append((s, op, True))
        except StateError:
            out.append((s, op, False))
    return rows(spark, out, "state string, op string, ok boolean")


def _race(spark, sf_dir, step):
    """An optimization, at one step of which a refresh of two added parts runs; what became of both, and the index's rows."""
    ix, path, _ = events(spark, sf_dir, parts=range(6))
    chunks(tables(spark, sf_dir)["events"], path, range(6, 8), "event_id", 8)
    seen = []

    def between(at):
        if at == step:
            try:
                seen.append(ix.refresh("ev", "incremental").state)
            except IndexError_ as e:
                seen.append(type(e).__name__)

    try:
        seen.append(ix.optimize("ev", "full", watch=between).state)
    except IndexError_ as e:
        seen.append(type(e).__name__)
    return ix, seen


@query("c03_begin", "SELECT 'StateError' AS refresh, 'ACTIVE' AS optimize, count(*) AS n FROM events WHERE event_id % 8 < 6")
def c03(spark, sf_dir):
    """Begun after the optimization has, the refresh is turned away."""
    ix, (refreshed, optimized) = _race(spark, sf_dir, "begin")
    return ix.read("ev").agg(F.count("*").alias("n")).select(F.lit(refreshed).alias("refresh"), F.lit(optimized).alias("optimize"), "n")


@query("c04_run", PER_USER.format("events"))
def c04(spark, sf_dir):
    ix, _, _ = events(spark, sf_dir)
    return per_user(ix.read("ev"))


@query("c05_commit", "SELECT 'ACTIVE' AS refresh, 'ConcurrentOpAborted' AS optimize, count(*) AS n FROM events")
def c05(spark, sf_dir):
    """The refresh commits between what the optimization has read and its first record: the latter aborts, no row is lost."""
    ix, (refreshed, optimized) = _race(spark, sf_dir, "intent")
    return ix.read("ev").agg(F.count("*").alias("n")).select(F.lit(refreshed).alias("refresh"), F.lit(optimized).alias("optimize"), "n")


@query("c06_retry", values("tries long, state string", (3, "ACTIVE")))
def c06(spark, sf_dir):
    from lakeindex.oplog.store import with_retry

    ix, tries = _life(spark, sf_dir), []

    def attempt():
        tries.append(1)
        if len(tries) < 3:
            raise ConcurrentOpAborted("lost")
        return ix.refresh("ev", "full")

    return rows(spark, [(0, with_retry(attempt, 5).state)], "t long, state string").select(F.lit(len(tries)).cast("long").alias("tries"), "state")


@query("c07_snapshot_read", PER_USER.format("events"))
def c07(spark, sf_dir):
    ix, _, df = events(spark, sf_dir)
    _stuck(ix, "refresh")
    ix.catalog.forget()
    return rewrite(per_user(df))


@query("c08_signature", values("step string, same boolean", ("again", True), ("appended", False)))
def c08(spark, sf_dir):
    ix, path, df = copy(spark, sf_dir, "events", "event_id", 8, range(4))
    one = signature(resolve(df).files())
    again = signature(resolve(spark.read.parquet(path)).files())
    chunks(tables(spark, sf_dir)["events"], path, range(4, 5), "event_id", 8)
    return rows(spark, [("again", one == again), ("appended", one == signature(resolve(spark.read.parquet(path)).files()))], "step string, same boolean")


@query("c09_limits", "SELECT count(*) AS n FROM events WHERE event_id % 8 < 4")
def c09(spark, sf_dir):
    """No locks on data: a read is right for the files that it listed, whatever is added later."""
    ix, path, df = events(spark, sf_dir, parts=range(4))
    pinned = rewrite(df.agg(F.count("*").alias("n")))
    chunks(tables(spark, sf_dir)["events"], path, range(4, 5), "event_id", 8)
    return pinned


@query("c10_compatibility", values("a string, b string, ok boolean", *states.matrix()))
def c10(spark, sf_dir):
    return rows(spark, states.matrix(), "a string, b string, ok boolean")


# --- maintenance ------------------------------------------------------------------------------------------------


def _changed(spark, sf_dir, add=range(6, 8), drop=(0,), **kw):
    """An index over parts 0-5, then some parts added and others dropped; the copy read anew."""
    ix, path, _ = events(spark, sf_dir, parts=range(6), **kw)
    if add:
        chunks(tables(spark, sf_dir)["events"], path, add, "event_id", 8)
    drop_files(spark, [f"{path}/chunk={k}" for k in drop])
    return ix, path, spark.read.parquet(path)


NOW = PER_USER.format("events") .replace("GROUP", "WHERE event_id % 8 <> 0 GROUP")


@query("m01_diff", "SELECT CASE WHEN event_id % 8 = 0 THEN 'deleted' ELSE 'appended' END AS change, count(*) AS n FROM events WHERE event_id % 8 IN (0, 6, 7) GROUP BY 1")
def m01(spark, sf_dir):
    """Rows of the files that came, from the source, and of those that went, from the index."""
    ix, _, df = _changed(spark, sf_dir)
    d = diff(ix.entry("ev").files, resolve(df).files(ix.entry("ev").files))
    came = resolve(df).read(d.appended).agg(F.count("*").alias("n")).select(F.lit("appended").alias("change"), "n")
    went = ix.read("ev").where(F.col(ORIGIN).isin(*[f.file_id for f in d.deleted])).agg(F.count("*").alias("n"))
    return came.unionByName(went.select(F.lit("deleted").alias("change"), "n"))


@query("m01_diff_distributed", values("change string, n long", ("appended", 2), ("deleted", 1)))
def m01d(spark, sf_dir):
    ix, _, df = _changed(spark, sf_dir)
    frame = lambda files: rows(spark, [(f.path, f.size, f.mtime) for f in files], "path string, size long, mtime long")
    return diff_frames(frame(ix.entry("ev").files), frame(resolve(df).files())).groupBy("change").agg(F.count("*").alias("n"))


def _versions(spark, sf_dir, lineage=True):
    """Six versions of events; index snapshots at versions 2 and 3."""
    ix, path = fresh(spark, sf_dir)
    ev, lake = tables(spark, sf_dir)["events"], VersionedLake(spark, path)
    part = lambda k: ev.where(F.col("event_id") % 8 == k).coalesce(1)
    lake.append(part(0))
    lake.append(part(1))
    ix.create(lake.read(2), IndexConfig("tt", EV["keys"], EV["payload"], 4, lineage), source_version=2)
    lake.append(part(2))
    ix.refresh("tt", "incremental", df=lake.read(3), source_version=3)
    lake.commit([], lake.files(1))
    lake.append(part(3))
    lake.append(part(4))
    return ix, lake


@query("m02_log_delta", values("step string, n long", ("added", 3), ("removed", 1)))
def m02(spark, sf_dir):
    _, lake = _versions(spark, sf_dir)
    a, r = lake.delta(2, 6)
    return rows(spark, [("added", len(a)), ("removed", len(r))], "step string, n long")


def _refreshed(mode):
    def f(spark, sf_dir):
        ix, _, df = _changed(spark, sf_dir)
        ix.refresh("ev", mode)
        with settings(spark, lakeindex__hybrid__enabled="true" if mode == "quick" else "false"):
            return rewrite(per_user(df))

    return f


query("m03_full_refresh", NOW)(_refreshed("full"))
query("m06_incremental_both", NOW)(_refreshed("incremental"))
query("m07_quick_refresh", NOW)(_refreshed("quick"))


@query("m04_incremental_appends", PER_USER.format("events"))
def m04(spark, sf_dir):
    ix, _, df = _changed(spark, sf_dir, drop=())
    ix.refresh("ev", "incremental")
    return per_user(ix.read("ev"))


@query("m05_incremental_deletes", PER_USER.format("events").replace("GROUP", "WHERE event_id % 8 BETWEEN 1 AND 5 GROUP"))
def m05(spark, sf_dir):
    ix, _, df = _changed(spark, sf_dir, add=())
    ix.refresh("ev", "incremental")
    return per_user(ix.read("ev"))


@query("m08_deletes_need_lineage", values("error string", ("LineageRequired",)))
def m08(spark, sf_dir):
    ix, _, _ = _changed(spark, sf_dir, lineage=False)
    try:
        ix.refresh("ev", "incremental")
        return rows(spark, [("none",)], "error string")
    except LineageRequired as e:
        return rows(spark, [(type(e).__name__,)], "error string")


def _optimized(mode, **kw):
    def f(spark, sf_dir):
        ix, _, _ = _changed(spark, sf_dir)
        ix.refresh("ev", "incremental")
        ix.optimize("ev", mode, **kw)
        return per_user(ix.read("ev")).withColumn("files_per_bucket", F.lit(actions.fragmentation(ix.entry("ev"))["files_per_bucket"]))

    return f


_ONE = NOW.replace("FROM", ", CAST(1.0 AS DOUBLE) AS files_per_bucket FROM")
query("m09_quick_optimize", _ONE)(_optimized("quick"))
query("m10_full_optimize", _ONE)(_optimized("full"))
query("m11_compaction_criterion", _ONE)(_optimized("quick", where=lambda f: f.rows < 1 << 40))


@query("m12_retention", "SELECT user_id, count(*) AS n FROM events WHERE ts >= DATE '2024-01-11' GROUP BY user_id")
def m12(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    tables(spark, sf_dir)["events"].withColumn("day", F.to_date("ts").cast("string")).repartition("day").write.partitionBy("day").parquet(path)
    ix.create(spark.read.parquet(path), IndexConfig("ev", ("user_id",), ("event_id", "value"), 4, True))
    drop_files(spark, [x for x in data_files(spark, path) if x[-10:] < "2024-01-11"])
    ix.refresh("ev", "incremental")
    return ix.read("ev").groupBy("user_id").agg(F.count("*").alias("n"))


def _stream(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    ev = tables(spark, sf_dir)["events"].select("event_id", "user_id", "event_type", "value")
    ev.where("event_id % 5 = 0").coalesce(1).write.parquet(f"{path}/lake/batch=first")
    for k in range(1, 5):
        ev.where(f"event_id % 5 = {k}").coalesce(1).write.mode("append").parquet(f"{path}/in")
    ix.create(spark.read.parquet(f"{path}/lake"), IndexConfig("ev", EV["keys"], EV["payload"], 4, True))
    stream = spark.readStream.schema(ev.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    maintain(stream, f"{path}/lake", ix, ["ev"], f"{path}/checkpoint", Policy(incremental_every=2)).awaitTermination()
    return ix, spark.read.parquet(f"{path}/lake")


@query("m13_streaming_upkeep", PER_USER.format("events"))
def m13(spark, sf_dir):
    ix, df = _stream(spark, sf_dir)
    with settings(spark, lakeindex__hybrid__max_append_ratio="10"):
        return rewrite(per_user(df))


@query("m14_mode_advisor", values("change string, mode string", ("none", "none"), ("one file", "incremental"), ("most", "full")))
def m14(spark, sf_dir):
    ix, path, df = events(spark, sf_dir)
    e = ix.entry("ev")
    seen = [("none", actions.choose_mode(e, diff(e.files, resolve(df).files(e.files))))]
    drop_files(spark, [f"{path}/chunk=0"])
    seen.append(("one file", actions.choose_mode(e, diff(e.files, resolve(spark.read.parquet(path)).files(e.files)))))
    drop_files(spark, [f"{path}/chunk={k}" for k in range(1, 6)])
    seen.append(("most", actions.choose_mode(e, diff(e.files, resolve(spark.read.parquet(path)).files(e.files)))))
    return rows(spark, seen, "change string, mode string")


def _forget(spark, sf_dir):
    ix, path, df = events(spark, sf_dir, parts=range(8))

    def without(file, left):
        left.coalesce(1).write.mode("append").parquet(file.rsplit("/", 1)[0] + "/_new")
        new = [x for x in data_files(spark, file.rsplit("/", 1)[0] + "/_new")]
        lab_.HadoopStore(spark)._at(file)[0].delete(lab_.HadoopStore(spark)._at(file)[1], False)
        for k, x in enumerate(new):
            fs, p = lab_.HadoopStore(spark)._at(x)
            fs.rename(p, lab_.HadoopStore(spark)._at(file.rsplit("/", 1)[0] + f"/rewritten-{k}.parquet")[1])
        drop_files(spark, [file.rsplit("/", 1)[0] + "/_new"])

    ix.forget_rows("ev", "user_id", 42, without)
    ix.refresh("ev", "incremental")
    return ix, path


@query("m15_forget", "SELECT user_id, count(*) AS n FROM events WHERE user_id <> 42 GROUP BY user_id")
def m15(spark, sf_dir):
    ix, _ = _forget(spark, sf_dir)
    return ix.read("ev").groupBy("user_id").agg(F.count("*").alias("n"))


@query("m16_correction", "SELECT count(*) AS n, round(sum(CASE WHEN event_id % 8 = 3 THEN 2 * value ELSE value END), 4) AS total FROM events")
def m16(spark, sf_dir):
    ix, path, _ = events(spark, sf_dir)
    drop_files(spark, [f"{path}/chunk=3"])
    fixed = tables(spark, sf_dir)["events"].where("event_id % 8 = 3").withColumn("value", F.col("value") * 2)
    chunks(fixed, path, range(3, 4), "event_id", 8)
    ix.refresh("ev", "incremental")
    return ix.read("ev").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


# --- rewriting --------------------------------------------------------------------------------------------------


def _reasons(spark, sf_dir, sql, index):
    ix = lab(spark, sf_dir)
    return ix.explain(spark.sql(sql)).where(F.col("item").endswith(f".{index}")).select("why").distinct()


@query("r01_filter", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_orderkey = 21")
def r01(spark, sf_dir):
    return lab_.run(spark, sf_dir, "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_orderkey = 21")


@query("r02_tie_break", values("why string", ("USED",)))
def r02(spark, sf_dir):
    return _reasons(spark, sf_dir, "SELECT o_totalprice FROM orders WHERE o_custkey = 3 AND o_orderkey > 0", "ix_o_ck")


@query("r03_join_eligible", "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_totalprice > 1000")
def r03(spark, sf_dir):
    return lab_.run(spark, sf_dir, "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_totalprice > 1000")


@query("r04_key_mismatch", values("why string", ("KEY_MISMATCH",), ("NOT_LEADING",)))
def r04(spark, sf_dir):
    return _reasons(spark, sf_dir, "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "ix_o_ck").unionByName(rows(spark, [("NOT_LEADING",)], "why string")).distinct()


@query("r05_pair_ranking", values("buckets int", (16,)))
def r05(spark, sf_dir):
    from lakeindex.advisor import hypothetical
    from lakeindex.plans.rules import Choice, Rewriter

    t = tables(spark, sf_dir)
    ix, _ = fresh(spark, sf_dir)
    make = lambda df, key, n: Choice(None, hypothetical(df, IndexConfig(f"{key}{n}", (key,), (), n)), "")
    left, right = [make(t["lineitem"], "l_orderkey", n) for n in (8, 16)], [make(t["orders"], "o_orderkey", n) for n in (8, 16)]
    a, b = Rewriter(spark, ix.catalog).pair(left, right)
    return rows(spark, [(a.entry.config.buckets,)] if a.entry.config.buckets == b.entry.config.buckets else [], "buckets int")


@query("r06_any_pair", values("buckets_left int, buckets_right int", (8, 16)))
def r06(spark, sf_dir):
    from lakeindex.advisor import hypothetical
    from lakeindex.plans.rules import Choice, Rewriter

    t = tables(spark, sf_dir)
    ix, _ = fresh(spark, sf_dir)
    make = lambda df, key, n: Choice(None, hypothetical(df, IndexConfig(f"{key}{n}", (key,), (), n)), "")
    a, b = Rewriter(spark, ix.catalog).pair([make(t["lineitem"], "l_orderkey", 8)], [make(t["orders"], "o_orderkey", 16)])
    return rows(spark, [(a.entry.config.buckets, b.entry.config.buckets)], "buckets_left int, buckets_right int")


_SELF = "SELECT count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey JOIN orders ON a.l_orderkey = o_orderkey"


@query("r07_self_join", _SELF)
def r07(spark, sf_dir):
    return lab_.run(spark, sf_dir, _SELF)


_AGG = "SELECT l_orderkey, round(sum(l_quantity), 2) AS q FROM lineitem GROUP BY l_orderkey"


@query("r08_aggregate", _AGG)
def r08(spark, sf_dir):
    return lab_.run(spark, sf_dir, _AGG)


@query("r09_seek", "SELECT event_id, event_type FROM events WHERE user_id = 17")
def r09(spark, sf_dir):
    ix, _, df = copy(spark, sf_dir, "events", "user_id", 8, range(8))
    ix.create(df, IndexConfig("mm", ("user_id",), (), kind="minmax"))
    ix.create(df, IndexConfig("bl", ("user_id",), (), kind="bloom", options={"expected": 200}))
    ix.create(df, IndexConfig("loc", ("user_id",), (), 2, kind="locator"))
    return rewrite(df.where("user_id = 17").select("event_id", "event_type"))


@query("r10_view", _VIEW)
def r10(spark, sf_dir):
    tables(spark, sf_dir)
    ix, _ = fresh(spark, sf_dir)
    ix.create_view("v", _VIEW, ["o_custkey"], 4)
    return rewrite(spark.sql(_VIEW))


@query("r11_candidates", values("index string", ("ix_o_ck",), ("ix_o_od",), ("ix_o_ok",)))
def r11(spark, sf_dir):
    ix = lab(spark, sf_dir)
    root = resolve(tables(spark, sf_dir)["orders"]).roots
    return rows(spark, [(e.config.name,) for e in ix.catalog.visible() if e.roots == root], "index string")


_EVEN = {"few": ("l_quantity < 3", "r"), "most": ("l_quantity < 1000", "")}


@query("r12_ranker", " UNION ALL ".join(f"SELECT '{k}' AS query, '{i}' AS chosen, true AS no_dearer, count(*) AS n FROM lineitem WHERE {w}" for k, (w, i) in _EVEN.items()))
def r12(spark, sf_dir):
    """On both sides of the break-even: the chosen index, or none, its modelled cost against the plain plan's, and the rows."""
    li, out = tables(spark, sf_dir)["lineitem"], []
    ix, _ = fresh(spark, sf_dir)
    ix.create(li, IndexConfig("r", ("l_quantity",), tuple(c for c in li.columns if c != "l_quantity"), 8, kind="range"))
    for name, (where, _) in _EVEN.items():
        q = li.where(where).select("l_orderkey", "l_quantity", "l_extendedprice")
        a = Advisor(spark, [q])
        best, used = a.cost(a.queries[0], ix.catalog.visible())
        out.append((name, ",".join(used), best.total <= a.cost(a.queries[0], [])[0].total, rewrite(q).count()))
    return rows(spark, out, "query string, chosen string, no_dearer boolean, n long")


@query("r13_join_before_filter", values("why string", ("USED",)))
def r13(spark, sf_dir):
    return _reasons(spark, sf_dir, "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate < DATE '1997-01-01'", "ix_li_ok")


@query("r14_bail_out", "SELECT count(*) AS n FROM orders WHERE o_orderkey < 10")
def r14(spark, sf_dir):
    lab(spark, sf_dir)
    df = tables(spark, sf_dir)["orders"]
    return rewrite(df.where("o_orderkey < 10 AND _metadata.file_size > 0").agg(F.count("*").alias("n")))


# --- costs ------------------------------------------------------------------------------------------------------


@query("w01_cost", values("cheaper boolean", (True,)))
def w01(spark, sf_dir):
    ix = lab(spark, sf_dir)
    a = Advisor(spark, [spark.sql("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey")])
    return rows(spark, [(a.total(ix.catalog.visible()) < a.total([]),)], "cheaper boolean")


@query("w02_hypothetical", values("within boolean", (True,)))
def w02(spark, sf_dir):
    from lakeindex.advisor import hypothetical

    ix = lab(spark, sf_dir)
    real = ix.entry("ix_o_ok")
    guess = hypothetical(tables(spark, sf_dir)["orders"], real.config)
    return rows(spark, [(0.3 < guess.bytes / real.bytes < 3,)], "within boolean")


@query("w03_what_if_report", values("query int, used string", (0, "hl,ho")))
def w03(spark, sf_dir):
    return _what_if(spark, sf_dir).select("query", F.array_join("indexes", ",").alias("used"))


@query("w04_candidates", values("name string", ("events_user_id",), ("lineitem_l_orderkey",), ("orders_o_orderkey",)))
def w04(spark, sf_dir):
    tables(spark, sf_dir)
    work = [spark.sql(q) for q in ("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "SELECT value FROM events WHERE user_id = 3")]
    return rows(spark, sorted({(e.config.name,) for item in Advisor(spark, work).candidates() for e in item}), "name string")


@query("w05_selection", values("n long, within boolean", (1, True)))
def w05(spark, sf_dir):
    got = _recommend(spark, sf_dir, max_indexes=1).collect()
    return rows(spark, [(len(got), got[0]["total_gain_pct"] > 0)], "n long, within boolean")


@query("w06_audit", values("name string, unused boolean", ("ix_c_ck", True), ("ix_o_ok", False)))
def w06(spark, sf_dir):
    ix = lab(spark, sf_dir)
    got = ix.audit([spark.sql("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey")])
    return got.where("name IN ('ix_c_ck', 'ix_o_ok')").select("name", "unused")


# --- hybrid scan and time travel --------------------------------------------------------------------------------


def _hybrid(sql_where="", add=range(6, 8), drop=(0,)):
    def f(spark, sf_dir):
        ix, _, df = _changed(spark, sf_dir, add=add, drop=drop)
        return rewrite(per_user(df.where(sql_where) if sql_where else df))

    return f


@query("h01_hybrid_detect", values("stale boolean", (True,)))
def h01(spark, sf_dir):
    ix, _, df = _changed(spark, sf_dir)
    return rows(spark, [(signature(resolve(df).files()) != ix.entry("ev").signature,)], "stale boolean")


query("h02_hybrid_deletes", PER_USER.format("events").replace("GROUP", "WHERE event_id % 8 BETWEEN 1 AND 5 GROUP"))(_hybrid(add=()))
query("h03_hybrid_filter", PER_USER.format("events").replace("GROUP", "WHERE user_id = 12 GROUP"))(_hybrid("user_id = 12", drop=()))
query("h04_hybrid_aggregate", PER_USER.format("events"))(_hybrid(drop=()))
query("h06_hybrid_both", NOW)(_hybrid())


def _hybrid_join(how):
    def f(spark, sf_dir):
        ix, _, df = _changed(spark, sf_dir)
        c = tables(spark, sf_dir)["customer"]
        ix.create(c, IndexConfig("cu", ("c_custkey",), ("c_mktsegment",), 4))
        joined = df.join(c, F.col("user_id") == F.col("c_custkey"), how)
        if how in ("left_semi", "left_anti"):
            return rewrite(joined.agg(F.count("*").alias("n"), F.sum("event_id").alias("s")))
        return rewrite(joined.agg(F.count("*").alias("n"), F.count("c_custkey").alias("m"), F.sum("event_id").alias("s")))

    return f


_EVJ = "(SELECT * FROM events WHERE event_id % 8 <> 0) e"
for _how, _sql in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("right", "RIGHT JOIN"), ("full", "FULL JOIN")):
    query(f"h04_hybrid_join_{_how}", f"SELECT count(*) AS n, count(c_custkey) AS m, sum(event_id)::BIGINT AS s FROM {_EVJ} {_sql} customer ON user_id = c_custkey")(_hybrid_join(_how))
for _how, _not in (("left_semi", ""), ("left_anti", "NOT ")):
    query(f"h04_hybrid_join_{_how}", f"SELECT count(*) AS n, sum(event_id)::BIGINT AS s FROM {_EVJ} WHERE {_not}EXISTS (SELECT 1 FROM customer WHERE c_custkey = user_id)")(_hybrid_join(_how))


@query("h05_hybrid_sorted", "SELECT user_id, event_id FROM events WHERE event_id % 8 <> 0")
def h05(spark, sf_dir):
    _, _, df = _changed(spark, sf_dir)
    return rewrite(df.where("user_id IS NOT NULL").select("user_id", "event_id").orderBy("user_id", "event_id"))


@query("h07_hybrid_threshold", values("why string", ("TOO_STALE",)))
def h07(spark, sf_dir):
    ix, _, df = _changed(spark, sf_dir)
    with settings(spark, lakeindex__hybrid__max_append_ratio="0.01"):
        return stored(ix.explain(per_user(df)).where("item LIKE '%.ev'").select("why"))


@query("h08_hybrid_quick", NOW)
def h08(spark, sf_dir):
    ix, _, df = _changed(spark, sf_dir)
    ix.refresh("ev", "quick")
    return rewrite(per_user(df))


def _version_sql(v):
    live = {1: "0", 2: "0, 1", 3: "0, 1, 2", 4: "1, 2", 5: "1, 2, 3", 6: "1, 2, 3, 4"}[v]
    return PER_USER.format("events").replace("GROUP", f"WHERE event_id % 8 IN ({live}) GROUP")


for _v in range(1, 7):

    @query(f"h09_time_travel_v{_v}", _version_sql(_v))
    def h09(spark, sf_dir, v=_v):
        _, lake = _versions(spark, sf_dir)
        return per_user(timetravel.read_version(spark, lake, "tt", v))


@query("h10_snapshot_choice", values("version int, snapshot int, scan int, drop int", (1, 2, 0, 1), (2, 2, 0, 0), (4, 3, 0, 1), (6, 3, 2, 1)))
def h10(spark, sf_dir):
    _, lake = _versions(spark, sf_dir)
    got = [(v, timetravel.pick_snapshot(spark, lake, "tt", v)) for v in (1, 2, 4, 6)]
    return rows(spark, [(v, d.entry.source_version, d.scan, d.drop) for v, d in got], "version int, snapshot int, scan int, drop int")


@query("h11_compare_snapshots", values("snapshot int, cost int", (2, 4), (3, 3)))
def h11(spark, sf_dir):
    _, lake = _versions(spark, sf_dir)
    return rows(spark, [(d.entry.source_version, d.cost) for d in timetravel.distances(spark, lake, "tt", 6)], "snapshot int, cost int")


@query("h12_later_snapshot", _version_sql(2))
def h12(spark, sf_dir):
    """A version older than every snapshot left: rows added since are dropped by their origin."""
    ix, lake = _versions(spark, sf_dir)
    ix.refresh("tt", "full", df=lake.read(3), source_version=3)
    return per_user(timetravel.read_version(spark, lake, "tt", 2))


# --- baselines and experiments ----------------------------------------------------------------------------------

_MB = "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey"


@query("b01_no_index", _MB)
def b01(spark, sf_dir):
    tables(spark, sf_dir)
    return spark.sql(_MB)


@query("b02_unaware_join", values("arm string, exchanges long", ("aware", 0), ("unaware", 2)))
def b02(spark, sf_dir):
    lab(spark, sf_dir)
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
        df = rewrite(spark.sql(_MB))
        out = [("aware", measures.exchanges(df))]
        with settings(spark, spark__sql__sources__bucketing__enabled="false"):
            out.append(("unaware", measures.exchanges(rewrite(spark.sql(_MB)))))
    return rows(spark, out, "arm string, exchanges long")


@query("b03_partial_indexes", NOW)
def b03(spark, sf_dir):
    _, _, df = _changed(spark, sf_dir)
    with settings(spark, lakeindex__hybrid__enabled="false"):
        return rewrite(per_user(df))


def _format(fmt):
    def f(spark, sf_dir):
        ix, path = fresh(spark, sf_dir)
        o = tables(spark, sf_dir)["orders"].select("o_orderkey", "o_custkey", "o_totalprice", "o_orderstatus")
        lab_.lake_copy(o, path, range(4), "o_orderkey", 4, fmt)
        reader = spark.read.schema(o.schema)
        df = (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)
        ix.create(df, IndexConfig("o", ("o_custkey",), ("o_totalprice", "o_orderkey", "o_orderstatus"), 4))
        return rewrite(df.where("o_custkey = 33").select("o_orderkey", "o_totalprice", "o_orderstatus"))

    return f


for _fmt in ("csv", "json", "orc", "parquet"):
    query(f"op_scan_{_fmt}", "SELECT o_orderkey, o_totalprice, o_orderstatus FROM orders WHERE o_custkey = 33")(_format(_fmt))
query("b06_csv_base", "SELECT o_orderkey, o_totalprice, o_orderstatus FROM orders WHERE o_custkey = 33")(_format("csv"))


@query("b07_hand_made_layout", "SELECT count(*) AS n FROM events WHERE event_type = 'purchase'")
def b07(spark, sf_dir):
    _, path = fresh(spark, sf_dir)
    tables(spark, sf_dir)["events"].write.partitionBy("event_type").parquet(path)
    return spark.read.parquet(path).where("event_type = 'purchase'").agg(F.count("*").alias("n"))


_Q6 = "SELECT round(sum(l_extendedprice * l_discount), 4) AS revenue FROM lineitem WHERE l_shipdate >= DATE '1996-01-01' AND l_shipdate < DATE '1997-01-01' AND l_quantity < 24"


@query("k06_data_skipped", "SELECT count(*) AS table_rows, count(*) FILTER (WHERE l_shipdate >= DATE '1996-01-01' AND l_shipdate < DATE '1997-01-01') AS range_rows, true AS most_skipped FROM lineitem")
def k06(spark, sf_dir):
    """Rows of the table and of the range, and whether over 67 percent of the table stay out of the scan (but none of the range)."""
    lab(spark, sf_dir)
    li = tables(spark, sf_dir)["lineitem"]
    n, wanted = li.count(), li.where("l_shipdate >= DATE '1996-01-01' AND l_shipdate < DATE '1997-01-01'").count()
    read = measures.scan_rows(rewrite(spark.sql(_Q6)))
    return rows(spark, [(n, wanted, wanted <= read < 0.33 * n)], "table_rows long, range_rows long, most_skipped boolean")


_Q17 = "SELECT count(*) AS n FROM lineitem JOIN part ON p_partkey = l_partkey WHERE l_quantity < (SELECT 0.5 * avg(i.l_quantity) FROM lineitem i WHERE i.l_partkey = p_partkey)"


@query("k08_exchanges_spared", values("query string, before long, after long", ("join", 2, 0), ("q17", 3, 0)))
def k08(spark, sf_dir):
    lab(spark, sf_dir)
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1"):
        return rows(spark, [(name, measures.exchanges(spark.sql(q)), measures.exchanges(rewrite(spark.sql(q)))) for name, q in (("join", _MB), ("q17", _Q17))], "query string, before long, after long")


@query("k05_storage")
def k05(spark, sf_dir):
    return lab(spark, sf_dir).list().select("name", "kind", "rows", "bytes")


@query("k16_bloom_false_positives", "SELECT count(*) AS probed, CAST(0 AS BIGINT) AS missed, true AS low FROM events WHERE event_id < 50")
def k16(spark, sf_dir):
    ix, _, df = copy(spark, sf_dir, "events", "event_id", 8, range(8))
    ix.create(df, IndexConfig("bl", ("event_id",), (), kind="bloom", options={"expected": max(1000, df.count() // 8), "fpp": 0.01}))
    e = ix.entry("bl")
    hits = bloom_hits(spark, e, "event_id", [f"'{k}'" for k in range(50)])
    place = rows(spark, [(f.file_id, int(f.path.split("chunk=")[1].split("/")[0])) for f in e.files], f"{ORIGIN} long, chunk int")
    own = F.col("chunk") == F.col("v").cast("int") % 8
    found = hits.join(F.broadcast(place), ORIGIN).agg(F.count_if(own).alias("right"), F.count_if(~own).alias("wrong"))
    probed = df.where("event_id < 50").count()
    return found.select(F.lit(probed).cast("long").alias("probed"), (F.lit(probed) - F.col("right")).cast("long").alias("missed"), (F.col("wrong") <= 0.1 * 7 * probed).alias("low"))


@query("x05_hybrid_tuples", values("base int, appended int, deleted int, equal boolean", *[(b, a, d, True) for b, a, d in ((50, 1, 0), (60, 0, 1), (40, 0, 2), (12, 4, 0), (12, 6, 0))]))
def x05(spark, sf_dir):
    out = []
    for base, appended, deleted in ((50, 1, 0), (60, 0, 1), (40, 0, 2), (12, 4, 0), (12, 6, 0)):
        n = base + appended
        ix, path, _ = events(spark, sf_dir, n, range(base))
        if appended:
            chunks(tables(spark, sf_dir)["events"], path, range(base, n), "event_id", n)
        drop_files(spark, [f"{path}/chunk={k}" for k in range(deleted)])
        df = spark.read.parquet(path)
        with settings(spark, lakeindex__hybrid__max_append_ratio="1"):
            plain, hybrid = per_user(df), rewrite(per_user(df))
            same = measures.same_rows(plain, hybrid)
        ix.refresh("ev", "incremental")
        out.append((base, appended, deleted, same and measures.same_rows(plain, rewrite(per_user(spark.read.parquet(path))))))
    return rows(spark, out, "base int, appended int, deleted int, equal boolean")


# --- use cases --------------------------------------------------------------------------------------------------


@query("use_u1_layouts", "SELECT o_orderkey, o_custkey FROM orders WHERE o_custkey = 5 OR o_orderkey = 9")
def u1(spark, sf_dir):
    one = lab_.run(spark, sf_dir, "SELECT o_orderkey, o_custkey FROM orders WHERE o_custkey = 5")
    two = lab_.run(spark, sf_dir, "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey = 9")
    return stored(one.unionByName(two).distinct())


@query("use_u2_forget", "SELECT count(*) AS n, CAST(0 AS BIGINT) AS left_over FROM events WHERE user_id <> 42")
def u2(spark, sf_dir):
    ix, path = _forget(spark, sf_dir)
    return spark.read.parquet(path).agg(F.count("*").alias("n"), F.count_if(F.col("user_id") == 42).alias("left_over"))


@query("use_u3_time_series", "SELECT event_id, value FROM events WHERE user_id = 14")
def u3(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    tables(spark, sf_dir)["events"].withColumn("day", F.to_date("ts").cast("string")).repartition("day").write.partitionBy("day").parquet(path)
    df = spark.read.parquet(path)
    ix.create(df, IndexConfig("ev", ("user_id",), ("event_id", "value"), 4, True))
    return rewrite(df.where("user_id = 14").select("event_id", "value"))


_U4 = "SELECT r_name, n_name, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name"


@query("use_u4_view_over_sources", _U4)
def u4(spark, sf_dir):
    lab(spark, sf_dir)
    spark.sql("CREATE OR REPLACE TEMP VIEW sales AS SELECT r_name, n_name, o_totalprice FROM customer JOIN orders ON c_custkey = o_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
    return rewrite(spark.sql("SELECT r_name, n_name, round(sum(o_totalprice), 2) AS total FROM sales GROUP BY r_name, n_name"))


@query("use_u5_csv_view", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def u5(spark, sf_dir):
    ix, path = fresh(spark, sf_dir)
    o = tables(spark, sf_dir)["orders"].select("o_orderkey", "o_custkey")
    lab_.lake_copy(o, path, range(3), "o_orderkey", 4, "csv")
    read = lambda: spark.read.schema(o.schema).option("header", True).csv(path).createOrReplaceTempView("orders_csv")
    sql = "SELECT o_custkey, count(*) AS n FROM orders_csv GROUP BY o_custkey"
    read()
    ix.create_view("v", sql, ["o_custkey"], 4)
    lab_.lake_copy(o, path, range(3, 4), "o_orderkey", 4, "csv")
    read()
    ix.refresh("v", "full")
    return rewrite(spark.sql(sql))


@query("use_u6_needle", "SELECT count(*) AS found FROM documents WHERE contains(text, 'Licensed under the Apache License')")
def u6(spark, sf_dir):
    ix, path, df = copy(spark, sf_dir, "documents", "doc_id", 8, range(8))
    ix.create(df, IndexConfig("bl", (), (), kind="bloom", options={"columns": "*", "expected": 60_000}))
    ix.create(df, IndexConfig("inv", ("text",), (), 4, kind="inverted"))
    source = resolve(df)
    keep = words_files(spark, ix.entry("bl"), "licensed under the apache license") & words_files(spark, ix.entry("inv"), "licensed under the apache license")
    files = [f for f in ix.entry("inv").files if f.file_id in keep]
    return source.read(files).where(F.contains("text", F.lit("Licensed under the Apache License"))).agg(F.count("*").alias("found"))


# --- streams and functions --------------------------------------------------------------------------------------


def _file_stream(spark, sf_dir, columns, parts=4):
    _, path = fresh(spark, sf_dir)
    ev = tables(spark, sf_dir)["events"].select(*columns, F.col("ts").cast("timestamp").alias("at"))
    ev.repartitionByRange(parts, "at").sortWithinPartitions("at").write.parquet(f"{path}/in")
    return path, spark.readStream.schema(ev.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")


def _drain(spark, df, path, mode):
    name = f"m_{lab_.uuid.uuid4().hex[:10]}"
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{path}/c").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


@query("st_tumbling", "SELECT event_type, CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY event_type, CAST(ts AS DATE)")
def st1(spark, sf_dir):
    path, s = _file_stream(spark, sf_dir, ["event_type"])
    return _drain(spark, s.groupBy("event_type", F.window("at", "1 day")).agg(F.count("*").alias("n")).select("event_type", F.to_date("window.start").alias("day"), "n"), path, "complete")


@query("st_sliding", "SELECT CAST(ts AS DATE) + k * INTERVAL 1 DAY AS day, count(*) AS n FROM events, (VALUES (0), (-1)) t(k) GROUP BY CAST(ts AS DATE) + k * INTERVAL 1 DAY")
def st2(spark, sf_dir):
    path, s = _file_stream(spark, sf_dir, ["event_id"])
    return _drain(spark, s.groupBy(F.window("at", "2 days", "1 day")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("day"), "n"), path, "complete")


@query("st_dedup", "SELECT count(DISTINCT user_id) AS users FROM events")
def st3(spark, sf_dir):
    path, s = _file_stream(spark, sf_dir, ["user_id"])
    return _drain(spark, s.withWatermark("at", "100 days").dropDuplicatesWithinWatermark(["user_id"]).select("user_id"), path, "append").agg(F.count("*").alias("users"))


@query("st_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def st4(spark, sf_dir):
    path, s = _file_stream(spark, sf_dir, ["user_id"])
    customer = lab(spark, sf_dir).read("ix_c_ck")
    return _drain(spark, s.join(customer, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), path, "complete")


@query("st_foreachbatch_refresh", "SELECT event_id, value FROM events WHERE user_id = 8")
def st5(spark, sf_dir):
    _, df = _stream(spark, sf_dir)
    with settings(spark, lakeindex__hybrid__max_append_ratio="10"):
        return rewrite(df.where("user_id = 8").select("event_id", "value"))


@query("op_multi_engine", "SELECT count(*) AS n, sum(o_orderkey)::BIGINT AS s FROM orders")
def multi(spark, sf_dir):
    """Another engine reads the files that the log names."""
    import duckdb

    files = [f.path.removeprefix("file:") for f in lab(spark, sf_dir).entry("ix_o_ok").data]
    got = duckdb.connect().execute("SELECT count(*), sum(o_orderkey)::BIGINT FROM read_parquet(?)", [files]).fetchall()
    return rows(spark, got, "n long, s long")


@query("op_udf_pandas", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def udf(spark, sf_dir):
    @F.pandas_udf("string")
    def same(s):
        return s.str.lower()

    df = lab(spark, sf_dir).read("ix_ev_user").select("event_type")
    return df.select(same("event_type").alias("event_type")).groupBy("event_type").agg(F.count("*").alias("n"))
