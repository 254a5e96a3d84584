"""What several operators share: lineage cuts, split-friendly join keys and connected components."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ``[^\x20\x09-\x0D]+``: a word is a run of anything but ASCII white space.
WHITE_WORD = r"[^\x20\x09-\x0D]+"
#: Edges of a graph whose components one task finds; larger graphs go by rounds.
LOCAL = 1 << 18
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder that the driver and all executors see; one of our own only in local mode, where none is named."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local"):
            raise ValueError("name a folder that the driver and all executors share in spark.checkpoint.dir")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="lakeindex-shared-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read from there.

    Neither a lost executor nor a second use computes it again. A written table, unlike a checkpoint, also has the
    size of its files as its size; a checkpoint keeps its plan's estimate, which multiplies with every join, and after some
    rounds of joins the estimate alone fills the driver. What an application has written goes when its driver ends.
    """
    spark = df.sparkSession
    folder = shared_folder(spark)
    if folder not in _folders:
        _folders.add(folder)
        atexit.register(drop, spark, f"{folder}/cut")
    path = f"{folder}/cut/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


_folders: set[str] = set()


def drop(spark: SparkSession, path: str) -> None:
    """Deletes a folder, if the session still runs."""
    with contextlib.suppress(Exception):
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def unplaced(c: Column) -> Column:
    """The same long without the partitioning known for ``c``.

    A join key written so gets an exchange of its own on both sides, and adaptive execution may then split a hot
    key's partition; over an aggregate's own partitioning it could not.
    """
    return F.bitwise_not(F.bitwise_not(c))


def ascii_lower(c: Column) -> Column:
    """Lower case for A-Z alone."""
    return F.translate(c, UPPER, LOWER)


def _facts(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def _united(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``node, component`` of all edges of these batches."""
    parts = [np.stack([b.column(i).to_numpy() for i in (0, 1)]) for b in batches if b.num_rows]
    if not parts:
        return
    nodes, place = np.unique(np.concatenate(parts, 1), return_inverse=True)
    a, b = place.reshape(2, -1)
    root = np.arange(len(nodes))
    while len(a):
        low, high = np.minimum(root[a], root[b]), np.maximum(root[a], root[b])
        apart = low < high
        a, b = a[apart], b[apart]
        np.minimum.at(root, high[apart], low[apart])
        while ((above := root[root]) != root).any():
            root = above
    yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(nodes[root])], ["node", "component"])


def components(edges: DataFrame) -> DataFrame:
    """Connected components of an undirected graph given as two long columns.

    At most ``LOCAL`` edges are united in one task: by rounds they take hundreds of stages with a task a partition each,
    and the driver keeps a record of every one. A larger graph alternates two star contractions: each node's larger
    neighbours are hung on its smallest neighbour, then its smaller ones are. Every round is a minimum by key and a join on
    that key, so no component of a larger graph is ever gathered in a task, and hot nodes are split by adaptive execution. Rounds
    grow with the logarithm of the graph's diameter.
    Null ends and loops are ignored. Returns ``node``, ``component`` (its smallest node); isolated nodes are absent.
    """
    a, b = (F.col(c) for c in edges.columns[:2])
    now = edges.where(a.isNotNull() & b.isNotNull() & (a != b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    now, seen = cut(now), None
    while (facts := _facts(now)) != seen and facts[0]:
        if seen is None and facts[0] <= LOCAL:
            return cut(now.coalesce(1).mapInArrow(_united, "node long, component long"))
        seen = facts
        both = now.select("u", "v").unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(unplaced(F.col("u")).alias("k"), F.least("u", "m").alias("m"))
        large = both.where(F.col("v") > F.col("u")).join(least, F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m")).select(unplaced(F.col("u")).alias("k"), "m")
        small = large.join(least, F.col("u") == F.col("k")).select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.*")
        now = cut(small.where(F.col("u") != F.col("v")).distinct())
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots)
