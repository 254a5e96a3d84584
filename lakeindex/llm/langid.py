"""Language identification by prediction by partial matching over bytes."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lakeindex.llm.shingles import _FOLD, buffers, slices

#: Longest context in bytes; texts a language is learned from, and the longest of them in characters where it has shorter ones.
ORDER, SAMPLE, LONGEST = 3, 400, 16_384
#: Characters of longer texts that a language without enough shorter ones is learned from.
LONG_SAMPLE = 1 << 20
#: Languages learned, those with the most labelled texts; characters learned from in all; code lengths kept in all.
LANGUAGES, CHARACTERS, CELLS = 64, 1 << 25, 1 << 25
UNKNOWN = "und"


@dataclass
class Model:
    """Frozen code lengths: bits of each symbol class after each context node, a column for each language."""

    languages: list[str]
    classes: np.ndarray
    node: np.ndarray
    bits: np.ndarray

    @property
    def width(self) -> int:
        return round(len(self.node) ** (1 / ORDER))

    def code_lengths(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Bits that each language's tree needs for each of the documents at these offsets."""
        out = np.zeros((len(at) - 1, len(self.languages)))
        raw, start = data[at[0] : at[-1]], at[:-1] - at[0]
        full = np.flatnonzero(np.diff(at))
        if not len(full):
            return out
        now, a = self.classes[raw].astype(np.int64), self.width
        context = np.zeros(len(now), np.int64)
        for back in range(ORDER, 0, -1):
            past = np.zeros(len(now), np.int64)
            past[back:] = now[:-back]
            for k in range(back):
                past[np.minimum(start[full] + k, at[1:][full] - at[0] - 1)] = 0
            context = context * a + past
        cost = self.bits[self.node[context] * a + now]
        out[full] = np.add.reduceat(cost, start[full], axis=0, dtype=np.float64)
        return out


def learn(texts: dict[str, list[str]], cells: int = CELLS) -> Model:
    """A context tree for each language, with escapes, frozen to code lengths.

    After a context seen ``t`` times with ``d`` different symbols, a symbol seen ``c`` times costs -log2(c / (t + d)); any other
    one costs the escape, -log2(d / (t + d)), and what it costs in the context one byte shorter. A context that the
    language never saw costs nothing to leave. Below the empty context all 256 bytes cost eight bits. A-Z are folded.
    At most ``cells`` code lengths are kept: where there are more, the rarest contexts of each length count as never seen.
    """
    languages = sorted(texts)
    joined = {x: [np.frombuffer(t.encode("utf-8", "surrogatepass"), np.uint8) for t in texts[x]] for x in languages}
    seen = np.unique(np.concatenate([np.zeros(0, np.uint8), *(_FOLD[b] for v in joined.values() for b in v)]))
    classes = np.ones(256, np.int32)  # 0: before the start, 1: bytes never learned
    classes[seen] = np.arange(2, len(seen) + 2)
    classes = classes[_FOLD]
    a, wide = len(seen) + 2, len(languages)
    streams = {x: [np.concatenate([np.zeros(ORDER, np.int64), classes[b]]) for b in v if len(b)] for x, v in joined.items()}
    room = max(1, cells // (ORDER * a * wide))
    bits = np.full((1, a, wide), 8.0, np.float32)  # below the empty context
    node = np.zeros(a**ORDER, np.int32)
    places: list[dict[int, int]] = []
    for order in range(ORDER + 1):
        counts = []
        for x in languages:
            keys = [sum(s[ORDER - j : len(s) - j] * a**j for j in range(order + 1)) for s in streams[x]]
            counts.append(np.unique(np.concatenate([np.zeros(0, np.int64), *keys]), return_counts=True))
        ids, which = np.unique(np.concatenate([np.zeros(0 if order else 1, np.int64), *(found // a for found, _ in counts)]), return_inverse=True)
        if len(ids) > room and order:
            often = np.bincount(which, np.concatenate([n for _, n in counts]), len(ids))
            ids = np.sort(ids[np.lexsort((ids, -often))[:room]])

        def shorter(c: int, order: int = order) -> int:
            return next((places[k][c % a**k] for k in range(order - 1, -1, -1) if c % a**k in places[k]), 0)

        parent = bits[[shorter(int(c)) for c in ids]]
        cost = parent.copy()
        for k, (found, n) in enumerate(counts):
            at = np.minimum(np.searchsorted(ids, found // a), len(ids) - 1)
            kept = ids[at] == found // a
            at, found, n = at[kept], found[kept], n[kept]
            total, kinds = np.bincount(at, n, len(ids)), np.bincount(at, minlength=len(ids))
            leave = np.where(kinds > 0, -np.log2(np.maximum(kinds, 1) / np.maximum(total + kinds, 1)), 0.0)
            cost[:, :, k] += leave[:, None]
            cost[at, found % a, k] = -np.log2(n / (total + kinds)[at])
        first = len(bits)
        places.append({int(c): first + i for i, c in enumerate(ids)})
        for i, c in enumerate(ids):
            node[int(c) :: a**order] = first + i
        bits = np.concatenate([bits, cost])
    return Model(languages, classes.astype(np.uint16), node, bits.reshape(-1, wide))


def _predictor(shared: object) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model: Model | None = shared.value  # type: ignore[attr-defined]
        for batch in batches:
            texts = batch.column(1)
            n = batch.num_rows
            pred, score, rate = np.full(n, UNKNOWN, object), np.zeros(n), np.zeros(n)
            known = pc.fill_null(pc.match_substring_regex(texts, r"\p{L}"), False).to_numpy(zero_copy_only=False)
            if model is not None and n:
                data, at = buffers(texts)
                for first, last in slices(at):
                    bits = model.code_lengths(data, at[first : last + 1])
                    best = bits.argmin(1)
                    least = bits[np.arange(last - first), best]
                    p = 1 / np.exp2(np.maximum(least[:, None] - bits, -1000)).sum(1)
                    use = known[first:last]
                    pred[first:last][use] = np.array(model.languages, object)[best[use]]
                    score[first:last] = np.where(use, p, 0)
                    rate[first:last] = np.where(use, least / np.maximum(np.diff(at[first : last + 1]), 1), 0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(pred.tolist(), pa.string()), pa.array(score), pa.array(rate)], ["doc_id", "key", "lang_pred", "score", "bits"])

    return predict


def fold(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 5; null for a null id."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5


def train(docs: DataFrame, sample: int = SAMPLE, languages: int = LANGUAGES) -> Model | None:
    """A model of the ``languages`` labels in ``lang`` with the most texts, from at most ``sample`` texts each of those not held out.

    Texts over ``LONGEST`` characters are learned from only where a language's shorter ones have fewer characters than
    that together: then up to ``LONG_SAMPLE`` characters of longer ones, one text at least. No text is shortened but one
    that is longer than ``LONG_SAMPLE`` by itself. A language is learned from at most its share of ``CHARACTERS``, or one
    text. The sample is the same in every run. None without any labelled text. At most ``languages`` rows, and the
    sample, come to the driver: both are bounded, whatever the labels are.
    """
    usable = docs.where(F.col("lang").isNotNull() & (F.length("text") > 0) & (fold(F.col("doc_id")) != 0)).select(F.col("lang").cast("string").alias("lang"), "text", F.pmod(F.xxhash64(F.col("doc_id").cast("string"), F.lit(3)), F.lit(1 << 30)).alias("h"), F.length("text").alias("size"))
    short = F.col("size") <= LONGEST
    more = F.when(~short, F.least("size", F.lit(LONG_SAMPLE)))
    facts = usable.groupBy("lang").agg(F.count("*").alias("all"), F.count_if(short).alias("n"), F.sum(F.when(short, F.col("size"))).alias("own"), F.sum(more).alias("more"), F.min(F.when(~short, F.col("h"))).alias("first"))
    facts = facts.orderBy(F.desc("all"), "lang").limit(languages).collect()
    if not facts:
        return None
    share = max(LONGEST, CHARACTERS // len(facts))

    def edge(wanted: int, there: int) -> int:
        return min(1 << 30, int(1.3 * wanted / there * (1 << 30)) + 1) if there else 0

    def near(n: int, own: int | None) -> int:
        return min(edge(sample, n), edge(2 * share, own or 0)) if n else 0

    def far(own: int | None, more: int | None, first: int | None) -> int:
        return 0 if first is None or (own or 0) >= LONGEST else max(first + 1, edge(min(share, LONG_SAMPLE), more or 0))

    edges = docs.sparkSession.createDataFrame([(r["lang"], near(r["n"], r["own"]), far(r["own"], r["more"], r["first"])) for r in facts], "l string, edge long, far long")
    chosen = usable.join(F.broadcast(edges), (F.col("lang") == F.col("l")) & (F.col("h") < F.when(short, F.col("edge")).otherwise(F.col("far"))))
    picked = chosen.select("lang", "h", F.substring("text", 1, LONG_SAMPLE).alias("text"), (~short).alias("long")).collect()
    texts: dict[str, list[str]] = {r["lang"]: [] for r in facts}
    taken, long_taken = dict.fromkeys(texts, 0), dict.fromkeys(texts, 0)
    for r in sorted(picked, key=lambda r: (r["lang"], r["long"], r["h"], r["text"])):
        x, n = r["lang"], len(r["text"])
        if taken[x] and taken[x] + n > share or r["long"] and long_taken[x] and long_taken[x] + n > LONG_SAMPLE:
            continue
        if len(texts[x]) < sample:
            texts[x].append(r["text"])
            taken[x] += n
            long_taken[x] += n if r["long"] else 0
    return learn(texts)


def predict(docs: DataFrame, model: Model | None, key: str | None = None) -> DataFrame:
    """``doc_id, key, lang_pred, score, bits`` of each row, from its text alone.

    ``score`` is the posterior of the best language under equal priors, ``bits`` its code length a byte. A null text or one
    without a letter is ``und`` with score 0; so is every text where there is no model. Whole texts are coded.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), (F.col(key) if key else F.lit(None)).cast("string").alias("key"))
    return named.mapInArrow(_predictor(shared), "doc_id long, key string, lang_pred string, score double, bits double")


def identify(docs: DataFrame) -> DataFrame:
    """``doc_id, held_out, lang_pred, score, bits``: learned on the documents not held out, predicted for all.

    A row with a null id is neither held out nor learned from. Extra columns are ignored.
    """
    out = predict(docs, train(docs))
    return out.select("doc_id", F.coalesce(fold(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"), "lang_pred", "score", "bits")
