import math
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from lakeindex.llm import langid
from lakeindex.llm.pseudonyms import Pseudonyms, luhn, pseudonymize


def slow_bits(train, text, order=3):
    """Code length of a text under one language's counts, straight from the definition."""
    fold = lambda b: bytes(c + 32 if 65 <= c <= 90 else c for c in b)
    seen = defaultdict(Counter)
    for t in train:
        b = fold(t.encode())
        padded = [None] * order + list(b)
        for i, c in enumerate(b):
            for k in range(order + 1):
                seen[tuple(padded[i + order - k : i + order])][c] += 1
    total = 0.0
    b = fold(text.encode())
    padded = [None] * order + list(b)
    for i, c in enumerate(b):
        for k in range(order, -1, -1):
            n = seen.get(tuple(padded[i + order - k : i + order]))
            if not n:
                continue
            t, d = sum(n.values()), len(n)
            if n[c]:
                total -= math.log2(n[c] / (t + d))
                break
            total -= math.log2(d / (t + d))
        else:
            total += 8
    return total


def test_language_of_long_texts_alone_is_learned(spark):
    north, south = ("".join(f"{a}{i % 7}{b} " for i in range(5000)) for a, b in (("kjø", "ngen"), ("lla", "mos")))
    rows = [(i, north[i:], "north") for i in range(20)] + [(100 + i, south[i : i + 200], "south") for i in range(20)] + [(200, "a", "tiny")] + [(201 + i, "zu " * 400_000, "tiny") for i in range(9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    assert all(len(t) > langid.LONGEST for _, t, x in rows if x == "north")
    model = langid.train(df)
    assert model.languages == ["north", "south", "tiny"]
    got = {r["doc_id"]: r["lang_pred"] for r in langid.predict(df, model).collect()}
    assert got == {d: x for d, t, x in rows if t != "a"} | {200: got[200]}


def test_code_lengths_equal_the_definition():
    texts = {"a": ["abracadabra", "Barbara"], "b": ["mississippi", "sip sip"]}
    model = langid.learn(texts)
    for t in ("abra", "MISS x", "", "zzz", "barsip abrac"):
        data = np.frombuffer(b"junk" + t.encode(), np.uint8)
        got = model.code_lengths(data, np.array([4, 4 + len(t)]))[0]
        assert got == pytest.approx([slow_bits(texts[x], t) for x in model.languages], abs=1e-3)


def test_rare_contexts_go_first(documents):
    rows = documents.where("length(text) > 0").select("text", "lang").collect()
    texts = {}
    for r in rows:
        texts.setdefault(r["lang"], []).append(r["text"][:3000])
    small, whole = langid.learn(texts, cells=200_000), langid.learn(texts)
    assert small.bits.size <= 200_000 + 2 * small.bits.shape[1] * 300 < whole.bits.size
    hits = 0
    for r in rows:
        data = np.frombuffer(r["text"].encode(), np.uint8)
        hits += small.languages[small.code_lengths(data, np.array([0, len(data)])).argmin()] == r["lang"]
    assert hits >= 0.9 * len(rows)


def test_dirty_labels_are_bounded(spark, documents, monkeypatch):
    dirty = documents.withColumn("lang", F.when(F.col("doc_id") % 10 == 7, F.concat(F.lit("x"), F.col("doc_id").cast("string"))).otherwise(F.col("lang")))
    model = langid.train(dirty, languages=4)
    assert model.languages == ["de", "en", "es", "fr"]
    monkeypatch.setattr(langid, "CHARACTERS", 4 * langid.LONGEST)
    small = langid.train(dirty, languages=4)
    assert small.languages == model.languages and small.bits.size < model.bits.size


def test_held_out_accuracy(documents):
    got = langid.identify(documents).join(documents.select("doc_id", "lang", "text"), "doc_id").collect()
    assert len(got) == documents.count()
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1
    held = [r for r in got if r["held_out"] and any(c.isalpha() for c in r["text"])]
    assert sum(r["lang_pred"] == r["lang"] for r in held) >= 0.95 * len(held)


def test_language_odd_rows(odd, nothing):
    got = langid.identify(odd).join(odd.select("doc_id", "text"), "doc_id").collect()
    assert all((r["lang_pred"] == "und") == (not any(c.isalpha() for c in r["text"] or "")) for r in got)
    assert langid.identify(odd).count() == odd.count()
    assert langid.identify(nothing).count() == 0
    assert {r["lang_pred"] for r in langid.identify(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


@given(st.integers(1, 10**19), st.data())
@settings(max_examples=100, deadline=None)
def test_permutation_and_inverse(size, data):
    x = data.draw(st.integers(0, size - 1))
    y = Pseudonyms(b"k").permute(x, size, "t")
    assert 0 <= y < size and Pseudonyms(b"k", inverse=True).permute(y, size, "t") == x


@pytest.mark.parametrize("size", [1, 2, 10, 100, 257])
def test_permutation_is_onto(size):
    assert sorted(Pseudonyms(b"k").permute(x, size, "t") for x in range(size)) == list(range(size))


VALID = [
    "mail to ann.34@mail7.example.com now",
    "at 42.144.35.254.",
    "card 4539 1488 0343 6467, 4539-1488-0343-6467 and 4539148803436467",
    "call +1 (017) 555-7713 or +49 30 9018 2033 or 212-555-0199, (212) 555-0199, +493090182033",
    "on 2024-02-29, 31/12/1999, 12/31/1999 and 1.2.2003",
    "ssn 123-45-6789",
    "iban GB82 WEST 1234 5698 7654 32 and DE89370400440532013000",
]


def test_formats_are_kept_and_undone():
    there, back = Pseudonyms(b"k"), Pseudonyms(b"k", inverse=True)
    for t in VALID:
        new, found = there.rewrite(t)
        assert sum(found.values()) >= 1 and new != t
        assert back.rewrite(new)[0] == t
        assert there.rewrite(t)[0] == new and Pseudonyms(b"other").rewrite(t)[0] != new
        if "ip" not in found:
            assert [c if not c.isalnum() else "x" for c in new] == [c if not c.isalnum() else "x" for c in t]
    new = there.rewrite(VALID[2])[0].replace(" ", "").replace("-", "")
    digits = [w for w in new.replace("card", "").replace("and", ",").split(",") if w]
    assert len(set(digits)) == 1 and luhn(digits[0][:-1]) == int(digits[0][-1])


#: Numbers of everyday texts, none of them anyone's.
ORDINARY = [
    "the mean was 314.1592 metres", "300 1500 people came", "in 120 1990 or so", "release 10.2.0.1 of it", "version 1.2.3.4", "v10.0.0.1", "firmware: 7.1.2.33",
    "pages 100-1200", "3.141.592.6535", "112-555-0199", "212-155-0199", "0.5 1234", "1 000 000", "2,500 4000", "IDs 555 2485", "+1 2", "x+1-2-3", "area 51",
]
#: Whole texts and what is personal in them, by hand.
FOUND = [
    ("ann@example.org and bob.b@mail.example.org", {"email": 2}),
    ("联系foo@bar.com或者", {"email": 1}),
    ("café@example.com, a_b@x.io", {"email": 2}),
    ("born 2/1/2020, i.e. 2020-01-02", {"date": 2}),
    ("+1 (017) 555-7713 123.45.6.78", {"phone": 1, "ip": 1}),
    ("(212) 555-0199; 212.555.0199; +44 20 7946 0958", {"phone": 3}),
    ("host 10.2.0.1, release 10.2.0.1", {"ip": 1}),
    ("the mean was 314.1592; card 4539148803436467", {"card": 1}),
]


def test_found_as_a_reader_would():
    for t, want in FOUND:
        new, found = Pseudonyms(b"k").rewrite(t)
        assert dict(found) == want, t
        assert Pseudonyms(b"k", inverse=True).rewrite(new)[0] == t


def test_dates_are_linked_across_spellings():
    names = Pseudonyms(b"k")
    for y, m, d in ((2020, 1, 2), (1999, 12, 31), (2003, 2, 1), (2024, 11, 10), (2024, 2, 29), (1900, 1, 1), (2099, 12, 31)):
        new = names.iso(f"{y}-{m:02d}-{d:02d}")
        for spelled in (f"{d}/{m}/{y}", f"{d:02d}/{m:02d}/{y}", f"{d}.{m}.{y}", *([f"{m}/{d}/{y}", f"{m:02d}/{d:02d}/{y}"] if d > 12 else [])):
            a, b, year = names.day(spelled).replace(".", "/").split("/")
            got = (a, b) if spelled.replace(".", "/").split("/")[0] in (str(d), f"{d:02d}") else (b, a)
            assert new == f"{year}-{int(got[1]):02d}-{int(got[0]):02d}"
            assert len(names.day(spelled)) == len(spelled) and Pseudonyms(b"k", inverse=True).day(names.day(spelled)) == spelled


@pytest.mark.parametrize("piece", ["中", "é", "a", "a.", "1", "1 ", "+1", "a@", "a@b.", "1.", "(2", "DE12", "9-"])
def test_texts_without_spaces_take_linear_time(piece):
    import time

    start = time.perf_counter()
    Pseudonyms(b"k").rewrite(piece * (1_000_000 // len(piece)) + " x@y.zz")
    assert time.perf_counter() - start < 15


def test_invalid_values_stay():
    for t in ("999.1.1.1", "4539148803436468", "2023-02-30", "45/45/2020", "000-12-3456", "GB00 WEST 1234 5698 7654 32", "plain words", "a@b", "12:30", "v1.2.3", "555-2485", *ORDINARY):
        assert Pseudonyms(b"k").rewrite(t) == (t, Counter())


def test_equal_values_stay_linked_across_documents(spark, documents, odd, nothing):
    df = spark.createDataFrame([(1, "from 42.144.35.254 x"), (2, "y 42.144.35.254"), (3, None), (None, "")], "doc_id long, text string")
    got = {r["doc_id"]: r for r in pseudonymize(df, b"k").collect()}
    ip = got[1]["text"].split()[1]
    assert ip != "42.144.35.254" and got[2]["text"] == f"y {ip}" and got[3]["text"] is None and got[None]["n_found"] == 0
    for table in (documents, odd):
        new = pseudonymize(table, b"k")
        assert new.count() == table.count()
        again = pseudonymize(new, b"k", inverse=True)
        left = again.select("doc_id", "text").exceptAll(table.select("doc_id", "text"))
        assert left.count() == 0
    assert pseudonymize(nothing, b"k").count() == 0
