"""The registered queries of this subpackage and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakeindex.llm.ann import nearest
from lakeindex.llm.fingerprints import fingerprint_documents
from lakeindex.llm.langid import identify
from lakeindex.llm.licenses import scan_licenses
from lakeindex.llm.line_dedup import SITES, dedup_lines
from lakeindex.llm.mixing import mix
from lakeindex.llm.near_dedup import near_duplicates
from lakeindex.llm.packing import pack_documents
from lakeindex.llm.pseudonyms import pseudonymize
from lakeindex.llm.token_files import new_folder, read_token_files, write_token_files

#: The key of the registered pseudonym query; a user gives their own.
DEMO_KEY = b"a key for the registered query only"


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(_documents(spark, sf_dir))


def op2_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(_documents(spark, sf_dir), words=3, similarity=Fraction(85, 100))


def op3_learned_partition_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 100 == 0)


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(_documents(spark, sf_dir))


def op5_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(_documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def op6_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_documents(_documents(spark, sf_dir))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(_documents(spark, sf_dir)).select("doc_id", "n_lines", "n_removed", "text")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(_documents(spark, sf_dir)).select("doc_id", "held_out", "lang_pred", "score")


def op9_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir)
    return read_token_files(write_token_files(docs, new_folder(docs)))


def op10_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudonymize(_documents(spark, sf_dir), DEMO_KEY)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_license_scan, op2_minhash_near_dedup, op3_learned_partition_ann, op4_best_fit_packing, op5_source_mixing, op6_document_fingerprints, op7_line_dedup, op8_language_id, op9_token_files, op10_pii_pseudonyms)
}

_MIX_SQL = r"""
WITH rows AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5('mix' || coalesce(doc_id::VARCHAR, '')) AS h
  FROM documents),
sources AS (
  SELECT source, sum(size)::BIGINT AS s,
         [5, 2, 1][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS w
  FROM rows GROUP BY source),
ordered AS (
  SELECT *, row_number() OVER (ORDER BY 2 * s / w::DOUBLE, source NULLS LAST) AS i FROM sources),
levels AS (
  SELECT *, (1.5 * sum(s) OVER () - coalesce(sum(2 * s) OVER (ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
            / (sum(w) OVER (ORDER BY i ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level
  FROM ordered),
stop AS (SELECT min(i) AS i FROM levels WHERE 2 * s > w * level),
goals AS (
  SELECT source, s, CASE WHEN stop.i IS NULL OR levels.i < stop.i THEN (2 * s)::DOUBLE
                         ELSE w * (SELECT level FROM levels l, stop p WHERE l.i = p.i) END AS target
  FROM levels, stop),
placed AS (
  SELECT r.doc_id, r.size, g.s AS source_size, g.target,
         sum(r.size) OVER (PARTITION BY r.source ORDER BY r.h, r.doc_id, r.size ROWS UNBOUNDED PRECEDING) - r.size AS start
  FROM rows r JOIN goals g ON r.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target,
       (greatest(0, least(size, floor(target)::BIGINT - start)) + greatest(0, least(size, floor(target)::BIGINT - start - source_size)))::BIGINT AS taken
FROM placed
"""

_LINES_SQL = f"""
WITH split AS (SELECT doc_id, source, text, string_split(text, chr(10)) AS parts FROM documents),
lines AS (
  SELECT doc_id, source, unnest(parts) AS raw, generate_subscripts(parts, 1) AS pos FROM split),
clean AS (SELECT doc_id, source, pos, raw, trim(raw, ' ' || chr(9) || chr(13)) AS line FROM lines),
often AS (
  SELECT line FROM clean WHERE line <> '' GROUP BY line HAVING count(DISTINCT source) >= {SITES}),
marked AS (
  SELECT c.*, o.line IS NOT NULL AND row_number() OVER (PARTITION BY c.line ORDER BY c.doc_id, c.pos) > 1 AS gone
  FROM clean c LEFT JOIN often o ON c.line = o.line)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_removed,
       coalesce(string_agg(raw, chr(10) ORDER BY pos) FILTER (NOT gone), '') AS text
FROM marked GROUP BY doc_id
"""

SQL: dict[str, str] = {"op5_source_mixing": _MIX_SQL, "op7_line_dedup": _LINES_SQL}
