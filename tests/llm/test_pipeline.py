"""The stages of the pipeline against brute-force versions."""

from collections import Counter

import corpus_pipeline
import numpy as np
import pytest
from lakeindex.llm import langid
from lakeindex.llm.line_dedup import SITES
from test_mixing_lines import brute_lines, brute_queue
from test_near_dedup import brute

STAGES = dict(corpus_pipeline.STAGES)


def taken(df, *columns):
    return Counter(tuple(r) for r in df.select(*columns).collect())


def brute_near(rows):
    """Rows (id, text) of which one of each group of near duplicates is left."""
    out = Counter(r for r in rows if r[0] is None or not (r[1] or "").strip(" \t\n\v\f\r"))
    left = sorted({r for r in rows if r not in out}, key=lambda r: r[0])
    groups = {}
    for i, _, root, _ in brute([(i, t) for i, (_, t) in enumerate(left)], 5, 4, 5):
        groups.setdefault(root, []).append(left[i])
    for group in groups.values():
        smallest = [r for r in group if r[0] == min(d for d, _ in group)]
        assert len(smallest) == 1  # no ties here, which a hash would break
        out[smallest[0]] += 1
    return out


def test_near_dedup_keeps_clean_rows(spark):
    a, b = (" ".join(f"{x}{i}" for i in range(40)) for x in "ab")
    rows = [(None, f"text number {i} without an id at all") for i in range(6)] + [(None, a)] * 2
    rows += [(1, a), (2, a + " tail"), (3, b), (3, "an unlinked text of the same id"), (4, b), (5, ""), (5, ""), (5, None), (6, " \t"), (7, "one row twice over and over"), (7, "one row twice over and over")]
    df = spark.createDataFrame([(d, t, "en", "s", len(t or "")) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = taken(STAGES["near_dedup"](spark, df, ""), "doc_id", "text")
    assert got == brute_near(rows)
    assert sum(n for (d, _), n in got.items() if d is None) == 8 and got[3, b] == 1 and got[3, "an unlinked text of the same id"] == 1 and got[4, b] == 0


@pytest.mark.parametrize("table", ["documents", "odd", "nothing"])
def test_near_dedup_equals_brute_force(spark, request, table):
    df = request.getfixturevalue(table)
    out = STAGES["near_dedup"](spark, df, "")
    assert out.columns == df.columns
    assert taken(out, "doc_id", "text") == brute_near([tuple(r) for r in df.select("doc_id", "text").collect()])


@pytest.mark.parametrize("table", ["documents", "odd", "nothing"])
def test_language_lines_and_mixing_equal_brute_force(spark, request, table):
    df = request.getfixturevalue(table)
    rows = [tuple(r) for r in df.select("doc_id", "text", "source").collect()]

    model = langid.train(df)

    def fits(text):
        data = np.frombuffer((text or "").encode(), np.uint8)
        return any(c.isalpha() for c in text or "") and model.code_lengths(data, np.array([0, len(data)])).min() / len(data) <= corpus_pipeline.STRANGE

    assert taken(STAGES["language_id"](spark, df, ""), "doc_id", "text", "source") == Counter(r for r in rows if fits(r[1]))

    want = Counter()
    for (d, text, _, removed), n in brute_lines(rows, SITES).items():
        if not removed or text.strip(" \t\r\n"):
            want[d, text] += n
    assert taken(STAGES["line_dedup"](spark, df, ""), "doc_id", "text") == want

    assert taken(STAGES["mixing"](spark, df, ""), "doc_id", "text", "source") == brute_queue(rows, corpus_pipeline.SHARE, corpus_pipeline.REPEATS)


@pytest.mark.parametrize("table", ["odd", "nothing"])
def test_run_is_its_stages_in_turn(spark, request, tmp_path, table):
    docs = request.getfixturevalue(table)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, "")
    assert taken(corpus_pipeline.run(spark, str(tmp_path)), *docs.columns) == taken(docs, *docs.columns)
