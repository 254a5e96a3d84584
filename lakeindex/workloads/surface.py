"""Sources, sinks, functions and streams around the methods: one query each, registered beside those of ``mechanics``."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import functions as F

from lakeindex.config import IndexConfig
from lakeindex.plans.session import rewrite
from lakeindex.workloads.lab import chunks, fresh, lab, tables
from lakeindex.workloads.mechanics import _drain, _file_stream, query, settings, values

# --- sources and sinks ------------------------------------------------------------------------------------------


@query("op_scan_partitioned", "SELECT event_type, count(*) AS n FROM events WHERE CAST(ts AS DATE) BETWEEN DATE '2024-01-05' AND DATE '2024-01-09' GROUP BY event_type")
def scan_partitioned(spark, sf_dir):
    """A predicate on the partition column of an indexed, partitioned source."""
    ix, path = fresh(spark, sf_dir)
    tables(spark, sf_dir)["events"].withColumn("day", F.to_date("ts")).repartition(8, "day").write.partitionBy("day").parquet(path)
    df = spark.read.parquet(path)
    ix.create(df, IndexConfig("day", ("day",), ("event_type",), 4))
    return rewrite(df.where("day BETWEEN DATE '2024-01-05' AND DATE '2024-01-09'").groupBy("event_type").agg(F.count("*").alias("n")))


@query("op_scan_text", "SELECT url AS value FROM pages")
def scan_text(spark, sf_dir):
    _, path = fresh(spark, sf_dir)
    tables(spark, sf_dir)["pages"].select("url").write.text(path)
    return spark.read.text(path)


@query("op_scan_binaryfile", values("files long, filled boolean", (8, True)))
def scan_binary(spark, sf_dir):
    """A listing by the binary-file source; contents are not read."""
    _, path = fresh(spark, sf_dir)
    chunks(tables(spark, sf_dir)["events"], path, range(8), "event_id", 8)
    found = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(path)
    return found.agg(F.count("*").alias("files"), (F.min("length") > 0).alias("filled"))


def _sink(fmt):
    def f(spark, sf_dir):
        _, path = fresh(spark, sf_dir)
        orders = lab(spark, sf_dir).read("ix_o_ok").select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice")
        orders.write.format(fmt).save(path)
        return spark.read.schema(orders.schema).format(fmt).load(path)

    return f


for _fmt in ("parquet", "csv", "json", "orc"):
    query(f"op_sink_{_fmt}", "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice FROM orders")(_sink(_fmt))


# --- operators --------------------------------------------------------------------------------------------------


@query("op_dropdup", "SELECT DISTINCT l_orderkey FROM lineitem")
def dropdup(spark, sf_dir):
    lab(spark, sf_dir)
    return rewrite(tables(spark, sf_dir)["lineitem"].select("l_orderkey", "l_partkey").dropDuplicates(["l_orderkey"]).select("l_orderkey"))


@query("op_subq_view", "SELECT o_custkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey")
def subq_view(spark, sf_dir):
    """An index is found through a temporary view."""
    lab(spark, sf_dir)
    spark.sql("SELECT o_custkey, l_linenumber FROM orders JOIN lineitem ON o_orderkey = l_orderkey").createOrReplaceTempView("ordered_lines")
    return rewrite(spark.sql("SELECT o_custkey, count(*) AS n FROM ordered_lines GROUP BY o_custkey"))


@query("op_struct_nested", "SELECT vec_id, label, embedding[1] AS first, len(embedding)::BIGINT AS n FROM embeddings WHERE label IS NOT NULL")
def nested(spark, sf_dir):
    """Arrays and structs as the payload of an index."""
    ix, _ = fresh(spark, sf_dir)
    df = tables(spark, sf_dir)["embeddings"]
    ix.create(df, IndexConfig("emb", ("label",), ("vec_id", "embedding"), 4))
    found = df.where("label IS NOT NULL").select("vec_id", "label", F.struct("embedding").alias("s"))
    return rewrite(found.select("vec_id", "label", F.element_at("s.embedding", 1).alias("first"), F.size("s.embedding").cast("long").alias("n")))


@query("op_udf_scalar", "SELECT event_type, count(*) AS n FROM (SELECT reverse(event_type) AS event_type FROM events) x GROUP BY event_type")
def udf_scalar(spark, sf_dir):
    """A row-at-a-time function with Arrow transfer."""
    back = F.udf(lambda s: None if s is None else s[::-1], "string", useArrow=True)
    df = lab(spark, sf_dir).read("ix_ev_user").select(back("event_type").alias("event_type"))
    return df.groupBy("event_type").agg(F.count("*").alias("n"))


@query("op_udf_udaf", "SELECT user_id, max(value) - min(value) AS spread FROM events GROUP BY user_id")
def udf_udaf(spark, sf_dir):
    """A user's aggregate as partial states of each Arrow batch, merged by built-in functions: no group is held whole."""

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield b.groupby("user_id", as_index=False)["value"].agg(lo="min", hi="max")

    states = lab(spark, sf_dir).read("ix_ev_user").select("user_id", "value").mapInPandas(partial, "user_id long, lo double, hi double")
    return states.groupBy("user_id").agg((F.max("hi") - F.min("lo")).alias("spread"))


@query("op_udf_udtf", "SELECT item_id, w AS word, count(*) AS n FROM (SELECT item_id, unnest(string_split(text, ' ')) AS w FROM benchmark) x GROUP BY item_id, w")
def udf_udtf(spark, sf_dir):
    class Words:
        def eval(self, text: str):
            for w in (text or "").split(" "):
                yield (w,)

    spark.udtf.register("words_of_text", F.udtf(Words, returnType="word string"))
    tables(spark, sf_dir)
    return spark.sql("SELECT item_id, word, count(*) AS n FROM benchmark, LATERAL words_of_text(text) GROUP BY item_id, word")


# --- streams ----------------------------------------------------------------------------------------------------


def _to_files(spark, df, path):
    """Append mode into a Parquet sink."""
    df.writeStream.format("parquet").outputMode("append").option("path", f"{path}/out").option("checkpointLocation", f"{path}/c").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{path}/out")


@query(
    "st_session",
    "SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events) x WHERE p IS NULL OR ts > p + INTERVAL 1 HOUR GROUP BY user_id",
)
def st_session(spark, sf_dir):
    """Sessions that end after an hour without an event, appended to files by the executors as they close; open ones are kept out of the heap.

    The watermark stays as far behind as the events span, so that files may come in any order. A last event, far enough ahead, closes all others.
    """
    path, s = _file_stream(spark, sf_dir, ["user_id"])
    span = spark.read.parquet(f"{path}/in").agg(F.max("at").alias("last"), F.expr("coalesce(unix_seconds(max(at)) - unix_seconds(min(at)), 0) + 1").alias("n"))
    behind = span.first()["n"]
    closing = span.select(F.lit(None).cast("long").alias("user_id"), F.expr(f"last + make_dt_interval(0, 2, 0, {behind})").alias("at"))
    closing.write.mode("append").parquet(f"{path}/in")
    found = s.withWatermark("at", f"{behind} seconds").groupBy("user_id", F.session_window("at", "1 hour")).agg(F.count("*").alias("n"))
    with settings(spark, spark__sql__streaming__stateStore__providerClass="org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"):
        return _to_files(spark, found.select("user_id"), path).groupBy("user_id").agg(F.count("*").alias("sessions"))


@query(
    "st_watermark_late",
    "SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events, (SELECT max(ts) - INTERVAL 1 DAY AS mark FROM events) m"
    " WHERE ts >= DATE '2024-01-10' GROUP BY CAST(ts AS DATE), mark HAVING CAST(ts AS DATE) + INTERVAL 1 DAY <= mark",
)
def st_late(spark, sf_dir):
    """The rows before the tenth come in a third file, two batches after the watermark was set beyond them: they are late."""
    _, path = fresh(spark, sf_dir)
    ev = tables(spark, sf_dir)["events"].select("event_id", F.col("ts").cast("timestamp").alias("at"))
    for part in ("at >= '2024-01-10' AND event_id % 2 = 0", "at >= '2024-01-10' AND event_id % 2 = 1", "at < '2024-01-10'"):
        ev.where(part).coalesce(1).write.mode("append").parquet(f"{path}/in")
    s = spark.readStream.schema(ev.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in").withWatermark("at", "1 day")
    return _to_files(spark, s.groupBy(F.window("at", "1 day")).agg(F.count("*").alias("n")).select(F.to_date("window.start").alias("day"), "n"), path)


@query(
    "st_stream_stream",
    "SELECT a.user_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase' GROUP BY a.user_id",
)
def st_streams(spark, sf_dir):
    """Purchases within an hour of a view: two streams joined on user and an interval, state bounded by watermarks."""
    path, s = _file_stream(spark, sf_dir, ["user_id", "event_type"])
    views = s.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("at").alias("seen")).withWatermark("seen", "100 days")
    buys = s.where("event_type = 'purchase'").select("user_id", "at").withWatermark("at", "100 days")
    met = views.join(buys, F.expr("u = user_id AND at > seen AND at <= seen + INTERVAL 1 HOUR"))
    return _to_files(spark, met.select("user_id"), path).groupBy("user_id").agg(F.count("*").alias("n"))


@query("st_output_modes", "SELECT event_type, count(*) AS updated, count(*) AS complete FROM events GROUP BY event_type")
def st_modes(spark, sf_dir):
    """The last update of each key is its row of the complete result."""
    got = {}
    for mode in ("update", "complete"):
        path, s = _file_stream(spark, sf_dir, ["event_type"])
        got[mode] = _drain(spark, s.groupBy("event_type").agg(F.count("*").alias("n")), path, mode).groupBy("event_type").agg(F.max("n").alias(mode))
    return got["update"].join(got["complete"], "event_type").select("event_type", F.col("update").alias("updated"), "complete")
