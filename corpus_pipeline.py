"""A corpus pipeline: language ID, line dedup, MinHash near-dedup, mixing to target weights, best-fit packing.

Every stage works on all that its predecessor kept. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lakeindex.llm.common import WHITE_WORD, cut
from lakeindex.llm.langid import UNKNOWN, predict, train
from lakeindex.llm.line_dedup import dedup_lines
from lakeindex.llm.mixing import mixed_documents
from lakeindex.llm.near_dedup import near_duplicates
from lakeindex.llm.packing import pack_documents

#: Bits a byte beyond which no learned language fits a text: random bytes of printable text take more.
STRANGE = 6.5
#: Words of the mix over all words of its input, and how often a document may be taken.
SHARE, REPEATS = 1.0, 2


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a learned language: those without letters, or that no learned language fits, go. ``lang`` is predicted only where it is null."""
    named = docs.withColumn("_key", F.xxhash64("text").cast("string"))
    found = predict(named, train(docs), key="_key").where((F.col("lang_pred") != UNKNOWN) & (F.col("bits") <= STRANGE))
    found = found.select(F.col("doc_id").alias("_d"), F.col("key").alias("_k"), F.col("lang_pred").alias("_l")).distinct()
    kept = named.join(found, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_key") == F.col("_k")))
    return kept.withColumn("lang", F.coalesce("lang", "_l")).select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Boilerplate lines stay at their first place only; a document of which nothing is left goes."""
    clean = dedup_lines(docs)
    left = clean.where((F.col("n_removed") == 0) | (F.btrim("text", F.lit(" \t\r\n")) != ""))
    return left.withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates (five-word shingles, similarity 0.8): the smallest id's, then by text hash.

    Rows are told apart by id and text (64 bits of hash), so rows of one id whose texts are no near duplicates all stay.
    A row without an id stays, and so does one whose text has no words. Of rows with equal id and text the first
    by the other columns stays.
    """
    key = F.when(F.col("doc_id").isNotNull(), F.xxhash64(F.col("doc_id"), F.col("text")))
    named = docs.withColumn("_row", key)
    found = near_duplicates(named.select(F.col("_row").alias("doc_id"), "text"), words=5, similarity=Fraction(8, 10), screened=False).where("component_id is not null and n_shingles > 0")
    names = named.where("_row is not null").select(F.col("_row").alias("r"), "doc_id").distinct()
    members = found.select(F.col("doc_id").alias("m"), "component_id").distinct().join(names, F.col("m") == F.col("r"))
    least = members.groupBy("component_id").agg(F.min(F.struct("doc_id", "r")).alias("x"))
    chosen = cut(least.select(F.col("x.r").alias("_chosen"), F.col("x.doc_id").alias("_d")))
    others = [F.col(f"`{c}`") for c in docs.columns if c not in ("doc_id", "text")]
    nth = F.row_number().over(Window.partitionBy("_row", "doc_id", "text").orderBy(F.to_json(F.struct(F.lit(0), *others))))
    has_words = F.col("_row").isNotNull() & F.coalesce(F.regexp_like("text", F.lit(WHITE_WORD)), F.lit(False))
    first = named.where(has_words).join(chosen, (F.col("_row") == F.col("_chosen")) & (F.col("doc_id") == F.col("_d"))).withColumn("_nth", nth).where("_nth = 1")
    return first.select(*docs.columns).unionByName(named.where(~has_words).select(*docs.columns))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at their target weights: a document taken twice is two rows."""
    return mixed_documents(docs, SHARE, REPEATS).select(*docs.columns)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 2048 tokens."""
    return pack_documents(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", language),
    ("line_dedup", lines),
    ("near_dedup", near),
    ("mixing", mixture),
    ("packing", packing),
]

#: Language ID, tokenizing and packing have no SQL form; tests hold the stages against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; each stage's result is stored before the next one reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = cut(docs)
    return docs
