import hashlib
import re
import struct
from collections import Counter

import pytest
import xxhash
from pyspark.sql import functions as F

from lakeindex.llm import fingerprints as fp


def edited(rows):
    order = sorted(rows)
    return {d: t[: len(t) - len(t) // 2] + order[(i + 1) % len(order)][1][: len(t) // 2] for i, (d, t) in enumerate(order)}


def test_edited_texts_and_likeness(documents):
    rows = [(r["doc_id"], r["text"] or "") for r in documents.select("doc_id", "text").collect()]
    want = edited(rows)
    got = {r["doc_id"]: r for r in fp.fingerprint_documents(documents).collect()}
    assert len(got) == len(rows)
    for d, t in rows:
        assert got[d]["n_chars"] == len(t)
        assert got[d]["edited_sha256"] == hashlib.sha256(want[d].encode()).hexdigest()
        assert 0 <= got[d]["near_edited"] <= 1 and 0 <= got[d]["near_next"] <= 1
    same = {}
    for d, t in rows:
        assert same.setdefault(t, got[d]["fingerprint"]) == got[d]["fingerprint"]
    assert len(set(same.values())) >= 0.99 * len(same)
    long = [d for d, t in rows if len(t) > 2000]
    assert sum(got[d]["near_edited"] for d in long) / len(long) > 0.35
    assert sum(got[d]["near_next"] for d in long) / len(long) < 0.12


def test_many_ranges_keep_the_order(documents, monkeypatch):
    monkeypatch.setattr(fp, "RANGE", 7)
    rows = [(r["doc_id"], r["text"] or "") for r in documents.select("doc_id", "text").collect()]
    want = edited(rows)
    got = {r["doc_id"]: r["edited_sha256"] for r in fp.fingerprint_documents(documents).select("doc_id", "edited_sha256").collect()}
    assert got == {d: hashlib.sha256(t.encode()).hexdigest() for d, t in want.items()}


@pytest.mark.parametrize("size", [1, 10_000])
def test_vector_is_a_sum(spark, size):
    parts = [f"paragraph {i}." for i in range(size)]
    df = spark.createDataFrame([("\n".join(parts), "\n".join(reversed(parts)), "\n".join(parts[: size // 2]), "\n".join(parts[size // 2 :]))], "a string, b string, c string, d string")
    v = df.select(*(fp.vector(F.col(c)).alias(c) for c in "abcd"))
    r = v.select("*", fp.combine(F.col("c"), F.col("d")).alias("sum"), fp.combine(F.col("a"), F.col("d"), -1).alias("less")).first()
    assert r["a"] == r["b"] == r["sum"] and r["less"] == r["c"]
    assert r["a"][:2] == [size, size]


def brute_vector(text):
    """Paragraphs, pieces, eight wide sums, and the 120 counters, as the docstrings say."""
    paragraphs = [p.strip(" ") for p in text.split("\n") if p.strip(" ")]
    pieces = [x.strip(" ") for p in paragraphs for x in re.findall(r"[^.!?]+[.!?]*|[.!?]+", p) if x.strip(" ")]
    digests = [hashlib.sha512(p.encode()).hexdigest() for p in paragraphs]
    wide = [sum(int(d[16 * i : 16 * i + 15], 16) for d in digests) % (1 << 60) for i in range(8)]
    sides = [[xxhash.xxh64_intdigest(x.encode(), xxhash.xxh64_intdigest(struct.pack("<i", n), 42)) for x in pieces] for n in (1, 2)]
    counters = [[sum(h >> j + 15 * lane & 1 for h in side) for lane in range(4)] for side in sides for j in range(15)]
    return len(paragraphs), len(pieces), wide, counters


def brute_likeness(a, b):
    if a == b:
        return 1.0
    va, vb = ([2 * c - v[1] for four in v[3] for c in four] for v in (a, b))
    dot = lambda p, q: float(sum(x * y for x, y in zip(p, q, strict=True)))
    own = dot(va, va) + dot(vb, vb)
    return max(0.0, min(1.0, 2 * dot(va, vb) / own)) if own else 0.0


def brute(rows):
    order = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0))
    out = {}
    for i, (d, t) in enumerate(order):
        other = order[(i + 1) % len(order)][1]
        new = t[: len(t) - len(t) // 2] + other[: len(t) // 2]
        v, e, n = brute_vector(t), brute_vector(new), brute_vector(other)
        out[d] = len(t), hashlib.sha256(new.encode()).hexdigest(), v, e, brute_likeness(v, e), brute_likeness(v, n)
    return out


def unpacked(fingerprint):
    """A fingerprint's text as the brute-force vector."""
    v = [int(fingerprint[15 * i : 15 * i + 15], 16) for i in range(70)]
    assert len(fingerprint) == 70 * 15
    low = (1 << 30) - 1
    odd = [(w & low, w >> 30 & low) for w in v[40:]]
    even = [(w - (a << 15) - (b << 45)) % (1 << 60) for w, (a, b) in zip(v[10:40], odd, strict=True)]
    return v[0], v[1], v[2:10], [[w & low, a, w >> 30 & low, b] for w, (a, b) in zip(even, odd, strict=True)]


def test_all_columns_equal_brute_force(documents):
    rows = [(r["doc_id"], r["text"] or "") for r in documents.select("doc_id", "text").collect()]
    want = brute(rows)
    got = fp.fingerprint_documents(documents).collect()
    assert len(got) == len(rows)
    for r in got:
        n, sha, v, e, near, beside = want[r["doc_id"]]
        assert (r["n_chars"], r["edited_sha256"]) == (n, sha)
        assert unpacked(r["fingerprint"]) == v and unpacked(r["edited_fingerprint"]) == e
        assert (r["near_edited"], r["near_next"]) == pytest.approx((near, beside), abs=1e-9)


def test_hundred_thousand_pieces_equal_brute_force(spark):
    a = "\n".join(". ".join(f"w{i} {k}" for k in range(100)) for i in range(1000))
    b = "Wher. " * 50_000
    rows = [(1, a), (2, b)]
    want = brute(rows)
    for r in fp.fingerprint_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        n, sha, v, e, near, beside = want[r["doc_id"]]
        assert (r["n_chars"], r["edited_sha256"], unpacked(r["fingerprint"]), unpacked(r["edited_fingerprint"])) == (n, sha, v, e)
        assert (r["near_edited"], r["near_next"]) == pytest.approx((near, beside), abs=1e-9)
    assert want[1][2][1] == 100_000


def test_hot_ids_are_parted_and_keep_the_order(spark, monkeypatch):
    monkeypatch.setattr(fp, "RANGE", 5)
    monkeypatch.setattr(fp, "RANGES", 16)
    rows = [(i, f"text {i}.\nmore {i}") for i in range(60)] + [(None, f"no id {i}") for i in range(150)] + [(30, f"same id {i}") for i in range(150)] + [(None, "no id, one text")] * 130 + [(60, "twice")] * 2
    df = spark.createDataFrame(rows, "doc_id long, text string")
    seen = fp.with_next(df).select("doc_id", "text", "next_text").collect()
    assert Counter((r["doc_id"], r["text"]) for r in seen) == Counter(rows)
    # every row is followed by one row: the texts taken as next are all texts, each as often as it is there
    assert Counter(r["next_text"] for r in seen) == Counter(t for _, t in rows)
    ids = {t: d for d, t in rows}
    rank = lambda t: (ids[t] is None, ids[t] or 0)
    backwards = [r for r in seen if rank(r["next_text"]) < rank(r["text"])]
    assert len(backwards) == 1 and backwards[0]["doc_id"] is None and ids[backwards[0]["next_text"]] == 0
    assert sum(r["next_text"] == r["text"] for r in seen) >= 129


def test_likeness_bounds(spark):
    df = spark.createDataFrame([("A b.\nC d.", "C d.\n  A b.", "", "E f. G h.")], "a string, b string, c string, d string")
    v = df.select(*(fp.vector(F.col(c)).alias(c) for c in "abcd"))
    r = v.select(fp.likeness(F.col("a"), F.col("b")), fp.likeness(F.col("a"), F.col("c")), fp.likeness(F.col("c"), F.col("c")), fp.likeness(F.col("a"), F.col("d"))).first()
    assert r[0] == 1.0 and r[1] == 0.0 and r[2] == 1.0 and r[3] < 0.5


def test_likeness_of_very_long_texts(spark):
    distinct = [f"piece {i}." for i in range(140_000)]
    texts = {
        "all": "\n".join(distinct[:70_000]),
        "half": "\n".join(distinct[:35_000]),
        "other": "\n".join(distinct[70_000:]),
        "equal": "Wher. " * 40_000,
        "edited": "Wher. " * 20_000 + " ".join(distinct[:20_000]),
    }
    rows = spark.createDataFrame([tuple(texts.values())], ", ".join(f"`{k}` string" for k in texts))
    v = rows.select(*(fp.vector(F.col(f"`{k}`")).alias(k) for k in texts))
    pairs = {("all", "half"): 2 / 3, ("all", "other"): 0.0, ("equal", "edited"): 0.8}
    got = v.select(*(fp.likeness(F.col(f"`{a}`"), F.col(f"`{b}`")) for a, b in pairs)).first()
    assert list(got) == pytest.approx(list(pairs.values()), abs=0.2)  # 120 counters: a standard error of about 0.09
    r = v.select(fp.counts(F.col("`equal`")), fp.combine(F.col("`all`"), F.col("`half`"), -1), fp.combine(F.col("`all`"), F.col("`other`"))).first()
    assert set(r[0]) == {0, 40_000}
    rest, whole = spark.createDataFrame([("\n".join(distinct[35_000:70_000]), "\n".join(distinct))], "a string, b string").select(fp.vector(F.col("a")), fp.vector(F.col("b"))).first()
    assert r[1] == rest and r[2] == whole


def test_odd_rows(odd, nothing):
    assert fp.fingerprint_documents(odd).count() == odd.count()
    assert fp.fingerprint_documents(nothing).count() == 0
    one = fp.fingerprint_documents(odd.where("doc_id = 5")).first()
    assert one["near_next"] == 1.0
