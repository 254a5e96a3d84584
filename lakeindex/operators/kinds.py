"""What each kind of index stores, and how its files are laid out."""

from __future__ import annotations

import re
import uuid
from abc import ABC, abstractmethod
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex.config import ORIGIN, SHADOW, IndexConfig, while_set
from lakeindex.errors import ConfigError
from lakeindex.functions import bloom_positions, bloom_size, interleave, tokens
from lakeindex.oplog.entry import DataFile, LogEntry
from lakeindex.plans.jvm import jvm_of
from lakeindex.sources.files import tidy, tidy_column

ROW_GROUP = "parquet.block.row.count.limit"


def text_columns(df: DataFrame) -> list[str]:
    return [f.name for f in df.schema if f.dataType.typeName() == "string"]


class IndexKind(ABC):
    """A kind of index. A new one is a subclass, registered in ``KINDS`` under its name."""

    name = ""
    #: Whether the index can stand for a scan of the source (else it only tells which files to read).
    covers = False
    #: Whether rows are hash-partitioned by the keys.
    bucketed = False
    #: Whether rows need the id of their source file even without lineage.
    needs_origin = True

    @abstractmethod
    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        """The rows of the index, from source rows (with ``__origin`` where kept)."""

    def keys(self, config: IndexConfig) -> list[str]:
        return list(config.indexed)

    def write(self, rows: DataFrame, config: IndexConfig, path: str) -> None:
        keys = self.keys(config)
        if self.bucketed:
            write_buckets(rows.repartition(config.buckets, *keys), path, config.buckets, keys, config.sort, config.options.get("row_group"))
        else:
            rows.write.mode("append").parquet(path)


def write_buckets(rows: DataFrame, path: str, buckets: int, keys: Sequence[str], sort: bool, row_group: int | None = None) -> None:
    """One file a bucket. The catalog entry that Spark needs for it is thrown away; the files stay.

    Spark would sort by bucket and then by the keys, with a full comparison of any two rows, since a task has one bucket only.
    So rows are sorted by the keys alone, and with as many writers as buckets allowed Spark adds no sort of its own.
    """
    table = f"lakeindex_{uuid.uuid4().hex}"
    writer = (rows.sortWithinPartitions(*keys) if sort else rows).write.format("parquet").bucketBy(buckets, *keys).option("path", path)
    if row_group:
        writer = writer.option(ROW_GROUP, row_group)
    with while_set(rows.sparkSession, "spark.sql.maxConcurrentOutputFileWriters", buckets):
        writer.saveAsTable(table)
    rows.sparkSession.sql(f"DROP TABLE {table}")


class Covering(IndexKind):
    """Key and payload columns, hash-partitioned by the keys and sorted in each partition."""

    name, covers, bucketed, needs_origin = "covering", True, True, False

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        origin = [ORIGIN] if ORIGIN in df.columns else []
        days = [F.to_date(c).alias(SHADOW + c) for c in config.indexed[:1] if df.schema[c].dataType.typeName() == "timestamp_ntz"]
        return df.select(*config.indexed, *config.included, *days, *origin)


class Range(Covering):
    """The same columns in key order over all files, whose bounds are kept: for ranges of the first key."""

    name, bucketed = "range", False

    def write(self, rows: DataFrame, config: IndexConfig, path: str) -> None:
        keys = self.keys(config)
        rows.repartitionByRange(config.buckets, *keys).sortWithinPartitions(*keys).write.mode("append").option(ROW_GROUP, config.options.get("row_group", 1_000_000)).parquet(path)


class ZOrder(Covering):
    """The same columns along a Z-curve of the keys' ranks, so that conditions on any of the keys skip files."""

    name, bucketed = "zorder", False

    def write(self, rows: DataFrame, config: IndexConfig, path: str) -> None:
        bits = config.options.get("bits", 6)
        shares = [i / 2**bits for i in range(1, 2**bits)]
        numeric = [F.unix_micros(F.col(c).cast("timestamp")) if rows.schema[c].dataType.typeName() in ("timestamp", "timestamp_ntz", "date") else F.hash(c) if rows.schema[c].dataType.typeName() == "string" else F.col(c).cast("double") for c in config.indexed]
        cuts = rows.agg(*[F.percentile_approx(n.cast("double"), shares, F.lit(1000)).alias(f"q{i}") for i, n in enumerate(numeric)]).first()
        ranks = []
        for i, n in enumerate(numeric):
            bounds = F.array(*[F.lit(float(x)) for x in (cuts[f"q{i}"] or [])] or [F.lit(0.0)])
            ranks.append(F.coalesce(_rank(bounds, n.cast("double")), F.lit(0)))
        ordered = rows.withColumn("__z", interleave(ranks, bits))
        ordered.repartitionByRange(config.buckets, "__z").sortWithinPartitions("__z").drop("__z").write.mode("append").parquet(path)


def _rank(bounds: Column, value: Column) -> Column:
    return F.size(F.filter(bounds, lambda b: b <= value))


class Locator(IndexKind):
    """Which files (or folders, or blocks of files) hold a key; the rows themselves stay in the source."""

    name = "locator"

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        grain = config.options.get("grain", "file")
        if grain not in ("file", "folder", "block"):
            raise ConfigError(f"bad grain {grain!r}")
        path = tidy_column(F.col("_metadata.file_path"))
        place = {"file": path, "folder": F.regexp_extract(path, r"^(.*)/[^/]*$", 1), "block": path}[grain]
        block = F.floor(F.col("_metadata.row_index") / config.options.get("block_rows", 10_000)) if grain == "block" else F.lit(0)
        return df.select(*config.indexed, place.alias("place"), block.cast("long").alias("block"), *([ORIGIN] if ORIGIN in df.columns else [])).distinct()

    def write(self, rows: DataFrame, config: IndexConfig, path: str) -> None:
        rows.repartition(config.buckets, *config.indexed).sortWithinPartitions(*config.indexed).write.mode("append").parquet(path)


class Bloom(IndexKind):
    """A bit set of values for each file and column; with ``columns="*"`` of the words of all text columns."""

    name = "bloom"

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        bits, hashes = bloom_size(config.options.get("expected", 10_000), config.options.get("fpp", 0.01))
        if config.options.get("columns") == "*":
            value = F.explode(F.array_distinct(F.flatten(F.array(*[F.coalesce(tokens(F.col(c)), F.array().cast("array<string>")) for c in text_columns(df)]))))
            sets = df.select(ORIGIN, F.lit("*").alias("column"), value.alias("value"))
        else:
            sets = None
            for c in config.indexed:
                one = df.where(F.col(c).isNotNull()).select(ORIGIN, F.lit(c).alias("column"), F.col(c).cast("string").alias("value"))
                sets = one if sets is None else sets.unionByName(one)
        places = sets.select(ORIGIN, "column", F.explode(bloom_positions(F.col("value"), bits, hashes)).alias("at")).distinct()
        part = places.select(ORIGIN, "column", F.expr("bitmap_bucket_number(at + 1)").alias("part"), F.expr("bitmap_bit_position(at + 1)").alias("bit"))
        return part.groupBy(ORIGIN, "column", "part").agg(F.expr("bitmap_construct_agg(bit)").alias("bits"))


class MinMax(IndexKind):
    """Least and greatest value, nulls and rows of each file."""

    name = "minmax"

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        aggs = [F.count("*").alias("rows")]
        for c in config.indexed:
            aggs += [F.min(c).alias(f"min_{c}"), F.max(c).alias(f"max_{c}"), F.count_if(F.col(c).isNull()).alias(f"nulls_{c}")]
        return df.groupBy(ORIGIN).agg(*aggs)


class Sketch(IndexKind):
    """Mergeable sketches of each file: distinct values (HyperLogLog), quantiles (KLL), counts (count-min)."""

    name = "sketch"

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        aggs = [F.count("*").alias("rows")]
        for c in config.indexed:
            kind = df.schema[c].dataType.typeName()
            aggs.append(F.hll_sketch_agg(F.col(c) if kind in ("integer", "long", "string", "binary") else F.col(c).cast("string")).alias(f"hll_{c}"))
            if kind in ("integer", "long", "short", "byte", "double", "float"):
                aggs.append(F.expr(f"kll_sketch_agg_double(cast(`{c}` as double))").alias(f"kll_{c}"))
            if kind in ("integer", "long", "string"):
                aggs.append(F.count_min_sketch(F.col(c), F.lit(0.01), F.lit(0.95), F.lit(7)).alias(f"cms_{c}"))
        return df.groupBy(ORIGIN).agg(*aggs)


class Inverted(IndexKind):
    """For each word of a text column the files, and the rows by an id column where one is given, that hold it."""

    name, bucketed = "inverted", True

    def keys(self, config: IndexConfig) -> list[str]:
        return ["token"]

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        ids = list(config.included)
        return df.select(F.explode(tokens(F.col(config.indexed[0]))).alias("token"), *ids, ORIGIN).distinct()


class View(IndexKind):
    """The result of a query as a table, hash-partitioned by its keys."""

    name, bucketed, needs_origin = "view", True, False

    def rows(self, df: DataFrame, config: IndexConfig) -> DataFrame:
        return df

    def keys(self, config: IndexConfig) -> list[str]:
        return list(config.indexed) or [config.options["columns"][0]]


KINDS: dict[str, IndexKind] = {k.name: k() for k in (Covering, Range, ZOrder, Locator, Bloom, MinMax, Sketch, Inverted, View)}


def bucket_of(name: str) -> int:
    """The bucket in a file name, or -1."""
    m = re.search(r"_(\d+)(?:\..*)?$", name)
    return int(m[1]) if m else -1


def describe_files(spark: SparkSession, path: str, generation: int, bucketed: bool, config: IndexConfig) -> tuple[DataFile, ...]:
    """The files that a build has written, with their rows, source files and key bounds, from their footers alone."""
    keys = list(config.indexed if config.kind == "zorder" else config.indexed[:1])
    out = []
    for name, size, rows, spans in jvm_of(spark).footers(path, [ORIGIN, *keys]):
        origin = spans[0]
        bounds = tuple((k, *s) for k, s in zip(keys, spans[1:], strict=True) if s)
        out.append(DataFile(tidy(name), size, bucket_of(name.rsplit("/", 1)[1]) if bucketed else -1, generation, rows, (int(origin[0]), int(origin[1])) if origin else (), bounds))
    return tuple(sorted(out, key=lambda f: f.path))


def relation(spark: SparkSession, entry: LogEntry, files: Sequence[DataFile] | None = None) -> object:
    """The logical plan that scans an index snapshot: its list of files, never its folder, with buckets where it has them."""
    from pyspark.sql.types import StructType

    jvm, kind = jvm_of(spark), KINDS[entry.config.kind]
    schema = StructType.fromJson(__import__("json").loads(entry.schema))
    plan = jvm.relation_of(spark.read.schema(schema).parquet(*[f.path for f in (entry.data if files is None else files)]))
    if kind.bucketed:
        keys = kind.keys(entry.config)
        plan = jvm.plans.bucketed(plan, entry.config.buckets, jvm.list(keys), jvm.list(keys if entry.config.sort else []))
    return plan


def scan(spark: SparkSession, entry: LogEntry, files: Sequence[DataFile] | None = None) -> DataFrame:
    """An index snapshot as a DataFrame."""
    return jvm_of(spark).frame(relation(spark, entry, files))


def in_folder(path: str, folder: str) -> bool:
    return tidy(path).startswith(tidy(folder).rstrip("/") + "/")
