import hashlib
import re
from collections import Counter, defaultdict
from fractions import Fraction

import duckdb
import pytest
from pyspark.sql import functions as F

from lakeindex.llm import mixing
from lakeindex.llm.line_dedup import dedup_lines
from lakeindex.llm.mixing import mix, mixed_documents, mixed_order, targets
from lakeindex.llm.queries import QUERIES, SQL


def by_sql(name, sf_dir):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf_dir}/documents.parquet'")
    cur = con.execute(SQL[name])
    return [c[0] for c in cur.description], Counter(cur.fetchall())


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, sf_dir, name):
    columns, want = by_sql(name, sf_dir)
    got = QUERIES[name](spark, sf_dir)
    assert Counter(tuple(r) for r in got.select(*columns).collect()) == want


def test_targets_stop_and_reshare():
    assert targets([100, 100, 100], [5, 2, 1], 1.5, 2) == pytest.approx([200, 500 / 3, 250 / 3])
    assert targets([10, 1000], [5, 2], 1.5, 2) == [20.0, 1495.0]
    assert targets([0, 0], [5, 2], 1.5, 2) == [0.0, 0.0]
    assert targets([7], [5], 2.0, 2) == [14.0]


def test_mix_reaches_targets(documents):
    rows = mix(documents).join(documents.select("doc_id", "source"), "doc_id").collect()
    per, goal = defaultdict(int), {}
    for r in rows:
        per[r["source"]] += r["taken"]
        goal[r["source"]] = r["target"]
        assert 0 <= r["taken"] <= 2 * r["size"]
    assert all(goal[s] - 1 <= per[s] <= goal[s] for s in per)
    assert sorted(map(tuple, mix(documents).collect())) == sorted(map(tuple, mix(documents.repartition(3)).collect()))


def test_order_is_fair(documents):
    taken = mix(documents)
    stream = mixed_order(taken).collect()
    assert [r["finish"] for r in stream] == sorted(r["finish"] for r in stream)
    total = Counter()
    for r in stream:
        total[r["doc_id"]] += r["words"]
    assert total == Counter({r["doc_id"]: r["taken"] for r in taken.collect() if r["taken"]})


def brute_queue(rows, share, repeats=2, weights=(5, 2, 1)):
    """Copies taken of each row (id, text, source): the queue of whole copies, walked one by one."""
    words = [len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for _, t, _ in rows]
    names = sorted({s for *_, s in rows}, key=lambda s: (s is None, s or ""))
    queue = []
    for k, name in enumerate(names):
        mine = sorted((i for i, r in enumerate(rows) if r[2] == name and words[i]), key=lambda i: (hashlib.md5(("mix" + ("" if rows[i][0] is None else str(rows[i][0]))).encode()).hexdigest(), words[i]))
        done = 0
        for i in mine * repeats:
            first, done = done == 0, done + words[i]
            queue.append((not first, Fraction(done, weights[k % len(weights)]), k, i))
    budget, served, out = Fraction(share) * sum(words), 0, Counter()
    for late, _, _, i in sorted(queue):
        if late and served + Fraction(words[i], 2) > budget:
            break
        served += words[i]
        out[rows[i]] += 1
    return out


@pytest.mark.parametrize("share", [0.05, 1.0, 1.5, 2.0])
def test_whole_documents_equal_brute_queue(documents, share):
    rows = [tuple(r) for r in documents.select("doc_id", "text", "source").collect()]
    got = Counter(tuple(r) for r in mixed_documents(documents, share).select("doc_id", "text", "source").collect())
    assert got == brute_queue(rows, share)


def test_no_source_is_emptied_and_repeated_rows_count_once_each(spark):
    rows = [(i, f"w{i} " * 10, "a") for i in range(50)] + [(100, "giant " * 900, "b"), (101, None, "c"), (102, "one", "c")] + [(None, f"no id {i}", "d") for i in range(5)] + [(7, "again and again", "e")] * 3
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    got = Counter(tuple(r) for r in mixed_documents(df, 0.3).collect())
    assert got == brute_queue(rows, 0.3)
    assert {r[2] for r in got} == set("abcde")


@pytest.mark.parametrize(("weights", "share", "repeats", "ranges"), [((5, 2, 1), 1.5, 2, 4096), ((5, 2, 1), 0.01, 2, 3), ((3, 7), 1.0, 3, 50), ((4,), 1.9, 2, 1), ((1, 9), 2.0, 2, 4096), ((1, 9), 3.0, 2, 7)])
def test_queue_ends_where_the_closed_form_does(documents, monkeypatch, weights, share, repeats, ranges):
    monkeypatch.setattr(mixing, "RANGES", ranges)
    monkeypatch.setattr(mixing, "targets", None)
    rows = mix(documents, weights, share, repeats).join(documents.select("doc_id", "source"), "doc_id").collect()
    sizes = {r["source"]: r["source_size"] for r in rows}
    names = sorted(sizes)
    want = dict(zip(names, targets([sizes[s] for s in names], [weights[i % len(weights)] for i in range(len(names))], share, repeats), strict=True))
    assert all(r["target"] == pytest.approx(want[r["source"]], rel=1e-12) for r in rows)


def test_mix_odd_rows(odd, nothing):
    rows = mix(odd).collect()
    assert len(rows) == odd.count() and sum(r["size"] for r in rows) == sum(len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for (t,) in odd.select("text").collect())
    assert mix(nothing).count() == 0
    assert set(mixed_documents(odd, 1.0).columns) == set(odd.columns)


def brute_lines(rows, sites):
    spread, first = defaultdict(set), {}
    for d, t, s in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        for i, x in enumerate((t or "").split("\n") if t is not None else []):
            x = x.strip(" \t\r")
            if x:
                if s is not None:
                    spread[x].add(s)
                first.setdefault(x, (d, i))
    out = []
    for d, t, _ in rows:
        parts = [] if t is None else t.split("\n")
        keep = [x for i, x in enumerate(parts) if len(spread[x.strip(" \t\r")]) < sites or not x.strip(" \t\r") or first[x.strip(" \t\r")] == (d, i)]
        out.append((d, None if t is None else "\n".join(keep), len(parts), len(parts) - len(keep)))
    return Counter(out)


@pytest.mark.parametrize("sites", [2, 3])
def test_lines_equal_brute_force(spark, documents, sites):
    extra = spark.createDataFrame([(9001, "shared\n\nown a\nshared", "s1"), (9002, "  shared \r\nown b", "s2"), (9003, "shared", "s3"), (9004, None, "s4"), (9005, "", None), (None, "shared\nnone", "s5")], "doc_id long, text string, source string")
    df = documents.select("doc_id", "text", "source").unionByName(extra)
    got = Counter((r["doc_id"], r["text"], r["n_lines"], r["n_removed"]) for r in dedup_lines(df, sites).collect())
    assert got == brute_lines([tuple(r) for r in df.collect()], sites)


def test_lines_odd_rows(odd, nothing):
    got = dedup_lines(odd, 2).collect()
    assert len(got) == odd.count() and dedup_lines(nothing).count() == 0
    assert dedup_lines(odd.withColumn("n_lines", F.lit("x")), 2).columns == [*odd.columns, "n_lines", "n_removed"]
