import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from lakeindex.llm.packing import cut_points, pack_documents, pack_lengths, sequences
from lakeindex.llm.token_files import TokenFile, encode, new_folder, read_file, read_token_files, write_token_files
from lakeindex.llm.tokens import Encoder, default_path

FILES = {"byte_bpe_50k.json": "led", "word_bpe_49k.json": "dropped"}
PLAIN = {f: Tokenizer.from_file(default_path(f)) for f in FILES}
FAST = {f: Encoder(default_path(f)) for f in FILES}


def ids_of(file, text):
    return PLAIN[file].encode(text or "", add_special_tokens=False).ids


@pytest.mark.parametrize("file", FILES)
def test_words_apart_give_the_same_ids(documents, file):
    assert FAST[file].mode == FILES[file]
    texts = [t for (t,) in documents.select("text").collect()]
    for t, got in zip(texts, FAST[file].encode(texts), strict=True):
        assert np.frombuffer(got, "<u4").tolist() == ids_of(file, t)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.text(alphabet=st.one_of(st.sampled_from(" \n\t\r ́ͅ'sIİΣς<|>.,1é \x1c​"), st.characters(codec="utf-8")), max_size=30), max_size=4))
def test_any_text_gives_the_same_ids(texts):
    texts = [*texts, "a <|endoftext|> b", "it's we'll  x", "x" * 80]
    for file, fast in FAST.items():
        for t, got in zip(texts, fast.encode(texts), strict=True):
            assert np.frombuffer(got, "<u4").tolist() == ids_of(file, t), (file, t)


def check_packing(df, rows):
    got = df.collect()
    want = Counter()
    for d, t in rows:
        ids = np.array([*ids_of("byte_bpe_50k.json", t), 0], "<u4")
        for k, (s, n) in enumerate(cut_points(len(ids), 2048)):
            want[d, k, s, n, zlib.crc32(ids[s : s + n].tobytes())] += 1
    assert Counter(tuple(r[:5]) for r in got) == want
    bins = defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    return len(bins), sum(r["length"] for r in got)


def test_packing_is_gapless_and_tight(documents):
    rows = [tuple(r) for r in documents.select("doc_id", "text").collect()]
    used, total = check_packing(pack_documents(documents), rows)
    assert used <= -(-total // 2048) * 1.06 + 1


def test_packing_odd_rows(odd, nothing):
    check_packing(pack_documents(odd), [tuple(r) for r in odd.select("doc_id", "text").collect()])
    assert pack_documents(nothing).count() == 0


def test_sequences_hold_the_ids(documents):
    few = documents.limit(20)
    packed = pack_documents(few, capacity=512, with_ids=True)
    for r in sequences(packed).collect():
        assert len(r["ids"]) <= 4 * 512 and len(r["pieces"]) >= 1


@given(st.dictionaries(st.integers(1, 30), st.integers(1, 40), max_size=12), st.integers(30, 40))
@settings(max_examples=200, deadline=None)
def test_bins_on_counts(counts, capacity):
    bins = pack_lengths(counts, capacity)
    used = Counter()
    for number, content in bins:
        assert number > 0 and sum(n * k for n, k in content) <= capacity
        for n, k in content:
            used[n] += k * number
            assert 3 * n <= capacity or sum(k for m, k in content if 3 * m > capacity) <= 2
    assert used == Counter(counts)
    least = max(-(-sum(n * k for n, k in counts.items()) // capacity), sum(k for n, k in counts.items() if 2 * n > capacity))
    assert sum(n for n, _ in bins) <= 1.5 * least + 1


@given(st.lists(st.lists(st.integers(0, 2**32 - 1), max_size=20), max_size=8))
@settings(max_examples=100, deadline=None)
def test_file_round_trip(docs):
    ids = np.array([x for d in docs for x in d], np.uint32)
    file = TokenFile(encode(ids, np.arange(len(docs)), np.ones(len(docs), bool), np.array([len(d) for d in docs], np.int64)))
    assert file.tokens().tolist() == ids.tolist() == [file.token(i) for i in range(len(ids))]
    assert [file.document(i).tolist() for i in range(len(docs))] == docs


def brute_files(rows):
    at, out = 0, Counter()
    for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")):
        ids = np.array([*ids_of("word_bpe_49k.json", t), 1], "<u4")
        out[d, at, len(ids), zlib.crc32(ids.tobytes())] += 1
        at += len(ids)
    return out


def test_files_equal_brute_force(documents, odd, nothing):
    for df in (documents, odd):
        files = write_token_files(df, new_folder(df))
        assert Counter(tuple(r) for r in read_token_files(files).collect()) == brute_files([tuple(r) for r in df.select("doc_id", "text").collect()])
    assert read_token_files(write_token_files(nothing, new_folder(nothing))).count() == 0


def test_random_access_into_written_files(documents):
    files = write_token_files(documents.where(F.col("doc_id") < 40), new_folder(documents)).orderBy("part", "seq").collect()
    for f in files:
        file = read_file(f["file"])
        whole = file.tokens()
        for i in range(0, file.n_tokens, 97):
            assert file.token(i) == whole[i]
