import numpy as np
from pyspark.sql import functions as F

from lakeindex.llm import ann


def exact(rows, queries, k):
    ids, x = np.array([i for i, _ in rows]), np.array([v for _, v in rows], np.float64)
    out = {}
    for q in queries:
        d = np.sqrt(((x - x[list(ids).index(q)]) ** 2).sum(1))
        order = [j for j in np.lexsort((ids, d)) if ids[j] != q][:k]
        out[q] = [(int(ids[j]), float(d[j])) for j in order]
    return out


def found(df, k=10, **kw):
    out = {}
    for r in ann.nearest(df, F.col("vec_id") % 100 == 0, k, **kw).orderBy("query_id", "rank").collect():
        out.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
        assert r["rank"] == len(out[r["query_id"]])
    return out


def test_recall(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = [(r["vec_id"], r["embedding"]) for r in df.collect()]
    got = found(df)
    want = exact(rows, list(got), 10)
    assert len(got) == sum(i % 100 == 0 for i, _ in rows)
    hits = sum(len({i for i, _ in got[q]} & {i for i, _ in want[q]}) for q in want)
    assert hits >= 0.93 * 10 * len(want)
    truth = dict(rows)
    for q, near in got.items():
        for i, s in near:
            assert abs(s - np.sqrt(((np.array(truth[i], float) - np.array(truth[q], float)) ** 2).sum())) < 1e-12


def test_large_partitions_are_parted_again(spark, monkeypatch):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    split, sizes = ann._split, []

    def watched(*args):
        out = split(*args)
        sizes.append(sorted(r["rows"] for r in out[2].collect()))
        return out

    monkeypatch.setattr(ann, "_split", watched)
    monkeypatch.setattr(ann, "SLICE", 128)
    near = ann.nearest(df, F.col("vec_id") % 100 == 0, partitions=6, leaf=300)
    rows = near.collect()
    assert sizes and all(sum(s) == df.count() for s in sizes) and len(sizes[-1]) > 12
    asked = df.where("vec_id % 100 = 0").count()
    assert len(rows) == 10 * asked and len({(r["query_id"], r["vec_id"]) for r in rows}) == len(rows)
    assert ann.recall(spark.createDataFrame(rows), df, F.col("vec_id") % 100 == 0) >= 0.9


def test_recall_counts_what_is_missing(spark):
    rows = [(i, [float(i), 1.0]) for i in range(30)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    near = ann.nearest(df, F.col("vec_id") == 0, 4)
    assert ann.recall(near, df, F.col("vec_id") == 0, 4) == 1
    assert ann.recall(near.where("rank <= 3"), df, F.col("vec_id") == 0, 4) == 0.75
    assert ann.recall(near, df.limit(0), F.col("vec_id") == 0, 4) == 1


def test_one_vector_alone_is_never_parted(spark):
    rows = [(i, [0.5, 0.5, 0.1]) for i in range(900)]
    got = found(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), partitions=4, leaf=100)
    assert got == {q: [(i, 0.0) for i in range(11) if i != q][:10] for q in range(0, 900, 100)}


def test_partitions_are_balanced(spark):
    x = np.random.default_rng(1).normal(size=(2000, 8)) + np.repeat(np.eye(8) * 6, 250, axis=0)
    graph = ann._nearest(x, x, 10, True)
    part = ann.balanced_parts(graph, 8, np.random.default_rng(2))
    assert np.bincount(part, minlength=8).max() <= np.ceil(1.1 * 250)
    assert (part[graph] == part[:, None]).mean() > 0.6


def test_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, None), (3, [0.0, 0.0]), (4, [nan, 1.0]), (5, [inf, 1.0]), (6, [None, 1.0]), (7, [2.0, 0.0]), (None, [1.0, 1.0]), (8, [0.0, 0.0, 1.0]), (1, [1.0, 0.0]), (100, [2.0, 0.0]), (9, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("home", F.lit("clash"))
    got = found(df)
    assert got == {0: [(1, 0.0), (1, 0.0), (7, 1.0), (100, 1.0)], 100: [(7, 0.0), (0, 1.0), (1, 1.0), (1, 1.0)]}
    assert ann.nearest(df.where("vec_id < 0"), F.lit(True)).count() == 0


def test_one_common_vector(spark):
    rng = np.random.default_rng(4)
    rows = [(i, [0.5, 0.5, 0.1] if i % 3 == 0 else [float(c) for c in rng.normal(size=3)]) for i in range(1500)]
    got = found(spark.createDataFrame(rows, "vec_id long, embedding array<float>"))
    want = exact([(i, np.array(v, np.float32)) for i, v in rows], [q for q in got if q % 3 == 0], 10)
    for q, near in want.items():
        assert got[q] == near
