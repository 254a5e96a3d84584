"""What rewriting did to a query, and why."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from lakeindex.plans.rules import Rewriter
from lakeindex.plans.session import catalog_of, executed, rewrite


def shape(df: DataFrame) -> dict[str, int]:
    """Operators of a physical plan that cost most, by count."""
    text = executed(df)
    text = text.split("== Initial Plan ==")[-1]
    return {"exchanges": len(re.findall(r"Exchange hashpartitioning", text)), "sorts": len(re.findall(r"\bSort \[", text)), "scans": len(re.findall(r"FileScan|Scan \w+ ", text)), "broadcasts": len(re.findall("BroadcastExchange", text))}


def explain(df: DataFrame) -> DataFrame:
    """Rows ``item, before, after, why``: plan shape without and with indexes, then a row for each index looked at."""
    spark = df.sparkSession
    catalog = catalog_of(spark)
    with catalog.paused():
        plain = df.select("*")
        rewriter = Rewriter(spark, catalog)
        rewriter.apply(plain._jdf.queryExecution().optimizedPlan())
        one, two = shape(plain), shape(rewrite(df))
    rows = [(k, str(one[k]), str(two[k]), "") for k in one]
    rows += [(f"{table}.{index}", "", "used" if why == "USED" else "", why) for table, index, why in dict.fromkeys(rewriter.reasons)]
    return spark.createDataFrame(rows, "item string, before string, after string, why string")
