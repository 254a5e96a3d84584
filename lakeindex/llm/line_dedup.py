"""Boilerplate lines that many sites share, found by their distinct-site spread and removed."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lakeindex.llm.common import cut, unplaced

#: Sites on which a line is boilerplate; log2 of the sketch's registers.
SITES, LOG_REGISTERS = 10, 12


def _line(c: Column) -> Column:
    return F.btrim(c, F.lit(" \t\r"))


def boilerplate(lines: DataFrame, sites: int = SITES) -> DataFrame:
    """Lines (``a``, ``b``: a 128-bit hash) on at least ``sites`` sites, and the first place of each.

    A HyperLogLog sketch of the sites is merged for each line. Estimates further from ``sites`` than five standard
    errors decide at once; the distinct sites of the others are counted exactly.
    """
    place = F.struct(F.col("doc_id"), F.col("h"), F.col("pos"))
    spread = lines.groupBy("a", "b").agg(F.hll_sketch_agg("site", LOG_REGISTERS).alias("sketch"), F.count("site").alias("n"), F.min(place).alias("first"))
    spread = cut(spread.where(F.col("n") >= sites).select("a", "b", F.hll_sketch_estimate("sketch").alias("seen"), "first"))
    slack = 1 + 5 * 1.04 / 2 ** (LOG_REGISTERS / 2) * sites
    near = spread.where(F.abs(F.col("seen") - sites) <= slack).select(unplaced(F.col("a")).alias("a2"), F.col("b").alias("b2"))
    pairs = lines.where(F.col("site").isNotNull()).join(near, (F.col("a") == F.col("a2")) & (F.col("b") == F.col("b2"))).select("a", "b", "site").distinct()
    exact = pairs.groupBy("a", "b").agg(F.count("*").alias("sites")).where(F.col("sites") >= sites).select(F.col("a").alias("a3"), F.col("b").alias("b3"))
    sure = spread.where(F.col("seen") - sites > slack)
    return sure.unionByName(spread.join(exact, (F.col("a") == F.col("a3")) & (F.col("b") == F.col("b3"))).select(*spread.columns)).select("a", "b", "first")


def dedup_lines(docs: DataFrame, sites: int = SITES, site: str = "source") -> DataFrame:
    """``docs`` (``doc_id``, ``text``, a site column) without the lines that stand on ``sites`` sites or more.

    Lines are parted by line feeds and compared without spaces, tabs and carriage returns at their ends; blank lines
    are never boilerplate. Each boilerplate line stays at its first place by ``doc_id`` (nulls first) and line number
    and goes everywhere else. A null site is no site. Returns all columns with ``text`` cleaned, and ``n_lines`` and
    ``n_removed`` (a column of that name in the input is replaced). A null text stays null, with no lines. Repeated rows
    are cleaned alike, so the first of them keeps its lines in every copy. The order of kept lines holds.
    """
    named = docs.drop("n_lines", "n_removed").withColumn("_h", F.xxhash64("text"))
    split = F.split("text", "\n")
    lines = named.where(F.col("text").isNotNull()).select("doc_id", F.col("_h").alias("h"), F.xxhash64(F.col(site).cast("string")).alias("site"), F.col(site).isNull().alias("no_site"), F.posexplode(split).alias("pos", "line"))
    lines = lines.withColumn("line", _line(F.col("line"))).where("line != ''")
    lines = lines.select("doc_id", "h", F.when(~F.col("no_site"), F.col("site")).alias("site"), "pos", F.xxhash64("line").alias("a"), F.xxhash64("line", F.lit(1)).alias("b"))
    often = boilerplate(lines, sites).select(unplaced(F.col("a")).alias("a9"), F.col("b").alias("b9"), "first")
    gone = lines.join(often, (F.col("a") == F.col("a9")) & (F.col("b") == F.col("b9"))).where(~F.struct("doc_id", "h", "pos").eqNullSafe(F.col("first")))
    gone = gone.groupBy("doc_id", "h").agg(F.collect_set("pos").alias("_gone")).select(F.col("doc_id").alias("_d"), unplaced(F.col("h")).alias("_g"), "_gone")
    joined = named.join(gone, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_h") == F.col("_g")), "left")
    kept = F.array_except(F.sequence(F.lit(0), F.size(split) - 1), "_gone")
    text = F.when(F.col("_gone").isNull(), F.col("text")).otherwise(F.array_join(F.transform(kept, lambda i: F.get(split, i)), "\n"))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.size(split)).cast("long")
    same = [c for c in named.columns if c not in ("text", "_h")]
    out = joined.select(*same, text.alias("text"), n.alias("n_lines"), F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_removed"))
    return out.select(*[c for c in docs.columns if c not in ("n_lines", "n_removed")], "n_lines", "n_removed")
