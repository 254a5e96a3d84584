import re
from collections import Counter, defaultdict
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from lakeindex.llm.common import components
from lakeindex.llm.near_dedup import BLOCK, CLOSE, _candidates, _signer, bands_for, differing, near_duplicates, signatures
from lakeindex.llm.shingles import buffers, words

FOLD = {i: i + 32 for i in range(65, 91)}


def shingles(text, k):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(FOLD))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def brute(rows, k, num, den):
    sets = [shingles(t, k) for _, t in rows]
    up = {d: d for d, _ in rows if d is not None}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    seen = defaultdict(list)
    for i, (d, _) in enumerate(rows):
        if d is None:
            continue
        for j, n in Counter(j for s in sets[i] for j in seen[s]).items():
            if den * n >= num * (len(sets[i]) + len(sets[j]) - n):
                a, b = root(d), root(rows[j][0])
                up[max(a, b)] = min(a, b)
        for s in sets[i]:
            seen[s].append(i)
    return Counter((d, len(sets[i]), None if d is None else root(d), d is None or root(d) == d) for i, (d, _) in enumerate(rows))


def result(df, k, sim, **kw):
    return Counter(tuple(r) for r in near_duplicates(df, k, sim, **kw).collect())


def test_whole_table_equals_brute_force(documents):
    rows = [tuple(r) for r in documents.select("doc_id", "text").collect()]
    assert result(documents, 3, Fraction(85, 100)) == brute(rows, 3, 85, 100)


def test_odd_rows(odd, nothing):
    rows = [tuple(r) for r in odd.select("doc_id", "text").collect()]
    for screened in (True, False):
        assert result(odd, 5, Fraction(4, 5), screened=screened) == brute(rows, 5, 4, 5)
    assert near_duplicates(nothing).count() == 0


def test_large_group_that_is_no_clique_is_split_over_tasks(spark):
    rng = np.random.default_rng(1)
    base = [f"w{i}" for i in range(80)]
    rows = []
    for d in range(4 * BLOCK):
        words = list(base)
        for p in rng.choice(80, rng.integers(0, 7), replace=False):
            words[p] = f"n{d}x{p}"
        rows.append((int(d * 7 % 263), " ".join(words)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert result(df, 3, Fraction(85, 100)) == brute(rows, 3, 85, 100)


def test_circulant_signature_estimates_jaccard():
    rng = np.random.default_rng(2)
    common, own = rng.integers(0, 1 << 62, 300).astype(np.uint64), rng.integers(0, 1 << 62, 200).astype(np.uint64)
    a, b = np.concatenate([common, own[:100]]), np.concatenate([common, own[100:]])
    s = signatures(np.concatenate([a, b]), np.array([400, 400]), 512)
    assert abs((s[0] == s[1]).mean() - 0.6) < 0.07


def test_bands_miss_almost_nothing_at_the_threshold():
    for t in (0.8, 0.85, 0.95, 1.0):
        bands, rows = bands_for(t)
        assert (1 - t**rows) ** bands <= 1e-8 and bands * rows <= 256


def test_components_of_a_long_chain(spark):
    edges = spark.range(1, 200).select(F.col("id").alias("a"), (F.col("id") - 1).alias("b")).union(spark.createDataFrame([(500, 501), (7, 7)], "a long, b long"))
    found = {r["node"]: r["component"] for r in components(edges).collect()}
    assert found == {**{i: 0 for i in range(200)}, 500: 500, 501: 500}


def unlike(templates=6, each=60, near=5, seed=3):
    """Texts that share a template's first half with ``each`` others (Jaccard 0.35 to 0.5), a fifth of them in near pairs."""
    rng, rows = np.random.default_rng(seed), []
    for t in range(templates):
        for i in range(each):
            own = [f"o{t}x{i}y{j}" for j in range(60)]
            rows.append([f"t{t}w{j}" for j in range(80)] + own)
            if i % near == 0:
                rows.append([f"t{t}w{j}" for j in range(80)] + own[:-int(rng.integers(1, 4))])
    ids = rng.permutation(len(rows)) * 3
    return [(int(d), " ".join(w)) for d, w in zip(ids, rows, strict=True)]


def linked_by_signatures(df, k, sim):
    bands, rows = bands_for(sim)
    signed = df.mapInArrow(_signer(k, bands, rows), "doc_id long, n_shingles long, c1 long, c2 long, bands array<long>, sketch binary")
    return _candidates(signed.select("doc_id", "bands", "sketch"), differing(sim, bands * rows), int(CLOSE * bands * rows))


def test_unlike_texts_of_one_bucket_make_no_candidate_component(spark, monkeypatch):
    for each, block in ((30, 2048), (120, 8)):
        monkeypatch.setattr("lakeindex.llm.near_dedup.SKETCHES", block)
        rows = unlike(each=each)
        df = spark.createDataFrame(rows, "doc_id long, text string")
        assert result(df, 3, Fraction(4, 5)) == brute(rows, 3, 4, 5)
        parts = components(linked_by_signatures(df, 3, 0.8)).groupBy("component").count().agg(F.max("count")).first()[0]
        assert parts <= 8


def test_a_pair_at_the_threshold_is_within_the_margin():
    rng = np.random.default_rng(4)
    for t, n in ((0.8, 235), (0.85, 234)):
        most = differing(t, n)
        assert (1 - t) * n < most < n
        assert (rng.binomial(n, 1 - t, 1_000_000) > most).sum() <= 2
    assert differing(1.0, 200) == 0


def test_words_of_a_polynomial_collision_differ():
    bits = [bin(i).count("1") % 2 for i in range(4096)]
    a, b = ("".join("ab"[x ^ flip] for x in bits) for flip in (0, 1))
    data, at = buffers(pa.array([a, "x " + a, b, "", " ", "A" + a[1:].upper()]))
    hashed, count = words(data, at)
    assert count.tolist() == [1, 2, 1, 0, 0, 1]
    assert hashed[0] == hashed[2] != hashed[3] and hashed[4] == hashed[0]
