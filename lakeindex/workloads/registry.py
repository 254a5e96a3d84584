"""All queries of the engine and their SQL."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession

from lakeindex.workloads import benchmarks, catalogue, figures, mechanics, reports, surface  # noqa: F401  (some add to mechanics.QUERIES)
from lakeindex.workloads.lab import Query, run


def _one(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    return run(spark, sf_dir, sql)


def sql_pairs() -> dict[str, tuple[str, str]]:
    out = {k: (v, v) for k, v in benchmarks.MICRO.items()}
    for prefix, group in (("tpch_", benchmarks.TPCH), ("ds_", benchmarks.TPCDS), ("cust_", benchmarks.CUSTOMER)):
        out |= {prefix + k: (v, v) for k, v in group.items()}
    out |= {"cust_" + k: v for k, v in benchmarks.CUSTOMER_BOTH.items()}
    return out | {k: (v, v) for k, v in catalogue.BOTH.items()} | catalogue.PAIRS


def queries() -> dict[str, Query]:
    return {name: partial(_one, sql=a) for name, (a, _) in sql_pairs().items()} | {k: q for k, (q, _) in mechanics.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: b for name, (_, b) in sql_pairs().items()} | {k: s for k, (_, s) in mechanics.QUERIES.items() if s}
