"""Plain file sources: resolving a DataFrame to its files, telling their changes, reading some of them."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field
from functools import reduce
from typing import Any

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from lakeindex.config import ORIGIN
from lakeindex.errors import ConfigError
from lakeindex.oplog.entry import FileEntry, LogEntry
from lakeindex.plans.jvm import jvm_of

#: Bytes of paths that are broadcast at once.
BROADCAST = 16 << 20
#: Local paths that Spark spells as they are, but for the slashes at their start.
_PLAIN = re.compile(r"file:/[\w./=-]*", re.ASCII)
FORMATS = {"ParquetFileFormat": "parquet", "CSVFileFormat": "csv", "JsonFileFormat": "json", "OrcFileFormat": "orc", "TextFileFormat": "text"}


def tidy(path: str) -> str:
    """One spelling of a path: local ones as ``file:/...``."""
    if path.startswith("file:"):
        return "file:/" + path[5:].lstrip("/")
    return "file:" + path if path.startswith("/") else path


def tidy_column(c: Column) -> Column:
    plain = F.when(F.contains(c, F.lit("%")), F.url_decode(c)).otherwise(c)
    return F.regexp_replace(plain, "^file:/+", "file:/")


@dataclass
class Source:
    """What a DataFrame that is a plain read of files reads."""

    spark: SparkSession
    format: str
    roots: tuple[str, ...]
    schema: StructType
    options: dict[str, str] = field(default_factory=dict)
    listed: tuple[tuple[str, int, int], ...] = ()

    def files(self, known: Iterable[FileEntry] = ()) -> tuple[FileEntry, ...]:
        """The files as entries; those already known keep their ids."""
        ids = {(f.path, f.size, f.mtime): f.file_id for f in known}
        last = max((f.file_id for f in known), default=-1)
        out = []
        for path, size, mtime in sorted(self.listed):
            key = (tidy(path), size, mtime)
            if key not in ids:
                last += 1
                ids[key] = last
            out.append(FileEntry(ids[key], *key))
        return tuple(out)

    def read(self, files: Sequence[FileEntry] | None = None) -> DataFrame:
        """All of the source, or some of its files."""
        reader = self.spark.read.format(self.format).options(**self.options).schema(self.schema)
        return reader.load(list(self.roots) if files is None else [f.path for f in files])

    def with_origin(self, files: Sequence[FileEntry]) -> DataFrame:
        """Rows of some files with the id of the file that each came from.

        The list of files goes to every task, at most ``BROADCAST`` bytes of paths at once: a longer list is read part by
        part. So rows never move to learn their file's id.
        """
        parts: list[list[FileEntry]] = [[]]
        size = 0
        for f in files:
            size += len(f.path)
            if size > BROADCAST and parts[-1]:
                parts.append([])
                size = len(f.path)
            parts[-1].append(f)

        def one(some: list[FileEntry]) -> DataFrame:
            plain = all(_PLAIN.fullmatch(f.path) for f in some)  # then all spellings are listed, and no row's path is matched against a pattern
            spelled = [(slashes + f.path[6:], f.file_id) for f in some for slashes in ("file:/", "file://", "file:///")] if plain else [(f.path, f.file_id) for f in some]
            path = F.col("_metadata.file_path")
            df = self.read(some).withColumn("__path", path if plain else tidy_column(path))
            ids = self.spark.createDataFrame(pa.table({"__p": pa.array([p for p, _ in spelled], pa.string()), ORIGIN: pa.array([i for _, i in spelled], pa.int64())}))
            return df.join(F.broadcast(ids), F.col("__path") == F.col("__p")).drop("__path", "__p")

        return reduce(DataFrame.unionByName, map(one, parts))


def resolve(df: DataFrame) -> Source:
    """The source of a plain read; anything else is refused."""
    spark = df.sparkSession
    jvm = jvm_of(spark)
    relation = jvm.relation_of(df)
    nodes = jvm.describe(relation)
    if len(nodes) != 1 or "roots" not in nodes[0] or nodes[0]["format"] not in FORMATS:
        raise ConfigError("an index is made of a plain read of files")
    listed = jvm.files(relation)
    if listed is None:
        raise ConfigError("the source does not list its files")
    options = dict(x.split("\t", 1) for x in jvm.plans.options(relation).splitlines() if "\t" in x)
    options = {k: v for k, v in options.items() if k not in ("path", "paths")}
    roots = tuple(tidy(r) for r in nodes[0]["roots"])
    if relation.relation().partitionSchema().length() and len(roots) == 1:
        options.setdefault("basePath", roots[0])
    return Source(spark, FORMATS[nodes[0]["format"]], roots, df.schema, options, tuple(listed))


def of_entry(spark: SparkSession, entry: LogEntry) -> Source:
    """The source that an index recorded, listed anew."""
    schema = StructType.fromJson(__import__("json").loads(entry.source_schema))
    reader = spark.read.format(entry.source_format).options(**entry.source_options).schema(schema)
    relation = jvm_of(spark).relation_of(reader.load(list(entry.roots)))
    return Source(spark, entry.source_format, entry.roots, schema, dict(entry.source_options), tuple(jvm_of(spark).files(relation) or ()))


@dataclass(frozen=True)
class FileDelta:
    """Files that came and files that went; a file written anew is in both."""

    appended: tuple[FileEntry, ...]
    deleted: tuple[FileEntry, ...]

    def __bool__(self) -> bool:
        return bool(self.appended or self.deleted)


def diff(recorded: Iterable[FileEntry], current: Iterable[FileEntry]) -> FileDelta:
    """What changed between two listings, by path, size and time."""
    key = lambda f: (f.path, f.size, f.mtime)
    old, new = {key(f): f for f in recorded}, {key(f): f for f in current}
    return FileDelta(tuple(f for k, f in new.items() if k not in old), tuple(f for k, f in old.items() if k not in new))


def diff_frames(recorded: DataFrame, current: DataFrame) -> DataFrame:
    """The same for listings too long for the driver: ``path, size, mtime, change``."""
    keys = ["path", "size", "mtime"]
    old, new = recorded.select(*keys, F.lit(1).alias("o")), current.select(*keys, F.lit(1).alias("n"))
    both = old.join(new, keys, "full_outer").where("o IS NULL OR n IS NULL")
    return both.select(*keys, F.when(F.col("o").isNull(), "appended").otherwise("deleted").alias("change"))


def signature(files: Iterable[FileEntry]) -> str:
    """Tells whether two sets of files are the same; independent of order, and sums over parts."""
    n, total = 0, 0
    for f in files:
        n += 1
        total += int.from_bytes(hashlib.blake2b(f"{f.path}|{f.size}|{f.mtime}".encode(), digest_size=8).digest(), "big")
    return f"{n}:{total % (1 << 64):016x}"


def spread(entry: LogEntry, delta: FileDelta) -> dict[str, Any]:
    """How large a change is against what is indexed, by bytes."""
    base = max(1, sum(f.size for f in entry.files))
    return {"append_ratio": sum(f.size for f in delta.appended) / base, "delete_ratio": sum(f.size for f in delta.deleted) / base}
