"""How buckets are written."""

import pyarrow.parquet as pq
from pyspark.sql.readwriter import DataFrameWriter

from lakeindex.config import IndexConfig
from lakeindex.workloads import lab


def test_buckets_are_sorted_without_a_second_sort(spark, sf_dir, monkeypatch):
    def never(*a):
        raise AssertionError("sorts by bucket and keys, row by row")

    monkeypatch.setattr(DataFrameWriter, "sortBy", never)
    writers = "spark.sql.maxConcurrentOutputFileWriters"
    before = spark.conf.get(writers)
    ix, _ = lab.fresh(spark, sf_dir)
    try:
        for keys in (["l_orderkey"], ["l_partkey", "l_suppkey"], ["l_shipdate", "l_returnflag"]):
            e = ix.create(lab.tables(spark, sf_dir)["lineitem"], IndexConfig("_".join(keys), keys, ["l_quantity"], 5))
            assert sorted(f.bucket for f in e.data) == list(range(5)) and sum(f.rows for f in e.data) == 6000
            for f in e.data:
                found = list(zip(*pq.ParquetFile(f.path.removeprefix("file:")).read(columns=keys).to_pydict().values(), strict=True))
                assert found == sorted(found)
    finally:
        lab.use(spark, sf_dir)
    assert spark.conf.get(writers) == before
