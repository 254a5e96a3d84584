"""Tables as views, the index set of the workloads, and scratch copies that may be changed."""

from __future__ import annotations

import hashlib
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex.api import Indexes
from lakeindex.config import IndexConfig
from lakeindex.errors import ConfigError
from lakeindex.oplog.store import HadoopStore
from lakeindex.plans.session import catalog_of, rewrite

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
_frames: dict[tuple[int, str], dict[str, DataFrame]] = {}
_labs: dict[tuple[int, str], Indexes] = {}
_roots: dict[int, str] = {}

#: name: (table, keys, payload, kind). The set that the benchmark shapes use.
INDEX_SET = {
    "ix_li_ok": ("lineitem", ["l_orderkey"], ["l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_shipdate", "l_returnflag", "l_linestatus"], "covering"),
    "ix_li_pk": ("lineitem", ["l_partkey"], ["l_quantity", "l_extendedprice", "l_discount", "l_shipdate", "l_suppkey", "l_orderkey"], "covering"),
    "ix_li_sk": ("lineitem", ["l_suppkey"], ["l_quantity", "l_extendedprice", "l_discount", "l_shipdate", "l_partkey", "l_orderkey"], "covering"),
    "ix_li_sd": ("lineitem", ["l_shipdate"], ["l_discount", "l_quantity", "l_extendedprice", "l_tax", "l_returnflag", "l_linestatus", "l_partkey"], "range"),
    "ix_o_ok": ("orders", ["o_orderkey"], ["o_custkey", "o_orderdate", "o_totalprice", "o_orderpriority", "o_orderstatus"], "covering"),
    "ix_o_ck": ("orders", ["o_custkey"], ["o_orderkey", "o_orderdate", "o_totalprice", "o_orderpriority", "o_orderstatus"], "covering"),
    "ix_o_od": ("orders", ["o_orderdate"], ["o_orderkey", "o_custkey", "o_totalprice", "o_orderpriority"], "range"),
    "ix_c_ck": ("customer", ["c_custkey"], ["c_name", "c_nationkey", "c_acctbal", "c_mktsegment"], "covering"),
    "ix_p_pk": ("part", ["p_partkey"], ["p_name", "p_brand", "p_type", "p_size", "p_retailprice"], "covering"),
    "ix_s_sk": ("supplier", ["s_suppkey"], ["s_name", "s_nationkey", "s_acctbal"], "covering"),
    "ix_ev_user": ("events", ["user_id"], ["event_id", "ts", "event_type", "value", "props"], "covering"),
}


def root(spark: SparkSession) -> str:
    """A scratch folder that all executors see: the session's shared one where it names one."""
    key = id(spark._jsparkSession)
    if key not in _roots:
        shared = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
        if not shared and not spark.sparkContext.master.startswith("local"):
            raise ConfigError("name a folder that all executors share in spark.checkpoint.dir")
        _roots[key] = f"{shared}/lakeindex-{uuid.uuid4().hex[:8]}" if shared else "file:" + tempfile.mkdtemp(prefix="lakeindex-")
    return _roots[key]


def tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The given tables, also as temporary views of their names."""
    key = (id(spark._jsparkSession), sf_dir)
    if key not in _frames:
        _frames[key] = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES}
    for name, df in _frames[key].items():
        df.createOrReplaceTempView(name)
    return _frames[key]


def namespace(sf_dir: str, tag: str = "") -> str:
    return tag + hashlib.blake2b(sf_dir.encode(), digest_size=4).hexdigest()


def use(spark: SparkSession, sf_dir: str, tag: str = "") -> Indexes:
    """A facade over this scale factor's own namespace."""
    spark.conf.set("lakeindex.system.path", f"{root(spark)}/system")
    spark.conf.set("lakeindex.namespace", namespace(sf_dir, tag))
    catalog_of(spark).forget()
    return Indexes(spark)


def lab(spark: SparkSession, sf_dir: str, buckets: int = 8) -> Indexes:
    """The workloads' index set, built once a session and scale factor."""
    frames, key = tables(spark, sf_dir), (id(spark._jsparkSession), sf_dir)
    ix = use(spark, sf_dir)
    if key not in _labs:
        _labs[key] = ix
        for name, (table, keys, payload, kind) in INDEX_SET.items():
            ix.create(frames[table], IndexConfig(name, keys, payload, buckets, kind=kind))
    return ix


def run(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """A query of the given tables through whatever indexes fit."""
    lab(spark, sf_dir)
    return rewrite(spark.sql(sql))


def fresh(spark: SparkSession, sf_dir: str) -> tuple[Indexes, str]:
    """An empty namespace and an empty folder, for what changes sources or indexes."""
    tag = uuid.uuid4().hex[:8]
    return use(spark, sf_dir, tag), f"{root(spark)}/data/{tag}"


def lake_copy(df: DataFrame, path: str, parts: range | list[int], key: str, n: int, fmt: str = "parquet") -> None:
    """Writes the rows of some of ``n`` parts (by key modulo n), one file each, under ``path``."""
    for k in parts:
        writer = df.where(F.pmod(F.col(key), F.lit(n)) == k).coalesce(1).write.mode("append")
        (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)


def chunks(df: DataFrame, path: str, parts: range | list[int], key: str, n: int) -> None:
    """The same in one job: a folder a part, each with one file."""
    some = df.withColumn("chunk", F.pmod(F.col(key), F.lit(n)).cast("int")).where(F.col("chunk").isin(*parts))
    some.repartition(len(parts), "chunk").write.mode("append").partitionBy("chunk").parquet(path)


def data_files(spark: SparkSession, path: str) -> list[str]:
    store = HadoopStore(spark)
    return [f"{path}/{x}" for x in store.names(path) if not x.startswith(("_", "."))]


def drop_files(spark: SparkSession, paths: list[str]) -> None:
    store = HadoopStore(spark)
    for p in paths:
        store.delete(p)


def stored(df: DataFrame) -> DataFrame:
    """A result pinned to the state the lake has now: collected rows of a small report, or its files written out."""
    path = f"{root(df.sparkSession)}/out/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


Query = Callable[[SparkSession, str], DataFrame]
