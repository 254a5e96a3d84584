"""Near-duplicate documents by circulant MinHash, banding and exact Jaccard verification."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakeindex.llm.common import components, cut, unplaced
from lakeindex.llm.shingles import _U, buffers, mix, shingle_sets, slices

#: Signature coordinates at most, and the chance at most that a pair at the threshold meets in no band.
COORDINATES, MISS = 256, 1e-8
#: Members of a candidate component that a task compares with its pivot.
BLOCK = 64
#: Share of the coordinates in which a member that leaves a bucket may differ from its hub, and signatures of those that
#: stay that a task compares with each other, or with as many.
CLOSE, SKETCHES = 0.07, 2048
_V = np.uint32


def bands_for(similarity: float) -> tuple[int, int]:
    """(bands, rows a band): the most rows whose bands fit in ``COORDINATES`` and miss less than ``MISS``."""
    for rows in range(12, 0, -1):
        p = similarity**rows
        bands = 1 if p >= 1 else math.ceil(math.log(MISS) / math.log1p(-p))
        if bands * rows <= COORDINATES:
            return bands, rows
    return COORDINATES, 1


def differing(similarity: float, coordinates: int) -> int:
    """Signature coordinates in which a pair at the threshold differs at most, with a chance of at most ``MISS`` for more."""
    apart, tail = 1 - similarity, 0.0
    for c in range(coordinates, 0, -1):
        tail += math.comb(coordinates, c) * apart**c * similarity ** (coordinates - c)
        if tail > MISS:
            return c
    return 0


def signatures(sets: np.ndarray, sizes: np.ndarray, coordinates: int) -> np.ndarray:
    """Circulant MinHash of the non-empty sets: a row each.

    The first permutation scatters a shingle over the 2^32 places; the second is read at that place shifted round by
    0, 1, 2, ... so that one pair of permutations gives every coordinate. Both are keyed bijections of the ring, which
    needs no table. The shift commutes with the second one's first multiplication, so each coordinate costs one
    addition, two mixing steps and a minimum.
    """
    place = (mix(sets ^ _U(0x5851F42D4C957F2D)) >> _U(32)).astype(_V)
    place *= _V(0xCC9E2D51)
    starts = np.concatenate(([0], np.cumsum(sizes[sizes > 0])))[:-1]
    out = np.empty((len(starts), coordinates), _V)
    t, s = np.empty_like(place), np.empty_like(place)
    for k in range(coordinates):
        np.add(place, _V(k * 0xCC9E2D51 & 0xFFFFFFFF), out=t)
        np.right_shift(t, _V(16), out=s)
        np.bitwise_xor(t, s, out=t)
        np.multiply(t, _V(0x85EBCA6B), out=t)
        np.right_shift(t, _V(13), out=s)
        np.bitwise_xor(t, s, out=t)
        np.multiply(t, _V(0xC2B2AE35), out=t)
        out[:, k] = np.minimum.reduceat(t, starts) if len(starts) else 0
    return out


def _signer(size: int, bands: int, rows: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, at = buffers(batch.column(1))
            for first, last in slices(at):
                sets, sizes = shingle_sets(data, at[first : last + 1], size)
                full = sizes > 0
                starts = np.concatenate(([0], np.cumsum(sizes[full])))[:-1]
                both = np.zeros((2, len(sizes)), _U)
                keys = np.zeros((len(sizes), bands), _U)
                if len(starts):
                    both[0, full] = np.add.reduceat(mix(sets ^ _U(0x2545F4914F6CDD1D)), starts)
                    both[1, full] = np.add.reduceat(mix(sets + _U(0x6A09E667F3BCC909)), starts)
                    least = signatures(sets, sizes, bands * rows).astype(_U).reshape(len(starts), bands, rows)
                    key = np.broadcast_to(np.arange(1, bands + 1, dtype=_U), (len(starts), bands)).copy()
                    for r in range(rows):
                        key = mix(key * _U(0x9E3779B97F4A7C15) + least[:, :, r])
                    keys[full] = key
                offsets = np.concatenate(([0], np.cumsum(np.where(full, bands * rows, 0)))).astype(np.int32)
                low = (least & _U(0xFF)).astype(np.uint8) if len(starts) else np.zeros(0, np.uint8)
                sketch = pa.Array.from_buffers(pa.binary(), len(sizes), [None, pa.py_buffer(offsets), pa.py_buffer(low.tobytes())])
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(np.where(full, bands, 0)))), pa.int32()), pa.array(keys[full].ravel().view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, last - first), pa.array(sizes), pa.array(both[0].view(np.int64)), pa.array(both[1].view(np.int64)), lists, sketch], ["doc_id", "n_shingles", "c1", "c2", "bands", "sketch"])

    return sign


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        if b.num_rows:
            one, other = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint8).reshape(b.num_rows, -1) for i in (2, 3))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array((one != other).sum(1).astype(np.int32))], ["hub", "doc_id", "apart"])


def _comparer(apart: int) -> Callable[[pa.Table], pa.Table]:
    def compare(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        node, at = table["doc_id"].to_numpy(), table["at"].to_numpy()
        sketch = np.frombuffer(b"".join(table["sketch"].to_pylist()), np.uint8).reshape(len(node), -1)
        _, label = np.unique(node, return_inverse=True)
        across, links = at.min() != at.max(), []
        for s in range(0, len(node), 16):
            near = (sketch[s : s + 16, None, :] != sketch[None, :, :]).sum(2) <= apart
            if across:
                near &= at[s : s + 16, None] != at[None, :]
            for i, row in enumerate(near, s):
                others = np.flatnonzero(row & (label != label[i]))
                for j in others[np.unique(label[others], return_index=True)[1]]:
                    links.append((node[i], node[j]))
                    label[label == label[j]] = label[i]
        pairs = np.array(links, np.int64).reshape(-1, 2)
        return pa.table({"hub": pa.array(pairs[:, 0], pa.int64()), "doc_id": pa.array(pairs[:, 1], pa.int64())})

    return compare


def _hubs(keys: DataFrame) -> DataFrame:
    """``key, hub, doc_id``: each bucket's members beside its smallest one."""
    met = keys.select("doc_id", F.explode("bands").alias("key"))
    hubs = met.groupBy("key").agg(F.min("doc_id").alias("hub"), F.max("doc_id").alias("top")).where("hub < top").select(unplaced(F.col("key")).alias("k"), "hub")
    return met.join(hubs, F.col("key") == F.col("k")).where("doc_id != hub").select("key", "hub", "doc_id")


def _candidates(keys: DataFrame, apart: int, close: int) -> DataFrame:
    """Candidate links of ``doc_id, bands, sketch``: all pairs of a bucket with at most ``apart`` coordinates apart hang together by them.

    A bucket's smallest member is its hub. By the triangle inequality over coordinates, whatever is at most ``apart``
    from a member ``close`` to the hub is at most ``close + apart`` from the hub: such members are linked to it and close
    ones leave. Those that stay, unless all of them are linked already, are members unlike each other that share a template:
    they are compared by signatures in blocks, a grid of blocks where a bucket has more than one, so no task holds more
    than two, and a task gives a forest and never all pairs. A document with several texts is linked by its nearest and
    leaves by its farthest one.
    """
    sketches = keys.select("doc_id", "sketch")
    star = cut(_hubs(keys).distinct())
    one = sketches.select(unplaced(F.col("doc_id")).alias("o"), F.col("sketch").alias("one"))
    both = star.select("hub", "doc_id").distinct().join(one, F.col("hub") == F.col("o")).select(unplaced(F.col("doc_id")).alias("d"), "hub", "one")
    both = both.join(sketches, F.col("d") == F.col("doc_id")).select("hub", "doc_id", "one", "sketch")
    seen = both.mapInArrow(_measure, "hub long, doc_id long, apart int").groupBy("hub", "doc_id").agg(F.min("apart").alias("lo"), F.max("apart").alias("hi"))
    seen = cut(seen.select("hub", "doc_id", (F.col("lo") <= close + apart).alias("met"), (F.col("hi") > close).alias("stays")))
    links = seen.where("met").select("hub", "doc_id")
    stay = seen.where("stays").select(F.col("hub").alias("h"), F.col("doc_id").alias("d"), "met")
    stay = star.join(stay, (F.col("hub") == F.col("h")) & (F.col("doc_id") == F.col("d"))).select("doc_id", "key", "met")
    open_ = stay.groupBy("key").agg(F.min("met").alias("all"), F.count("*").alias("n")).where("not all and n > 1").select(unplaced(F.col("key")).alias("k"))
    left = cut(stay.join(open_, F.col("key") == F.col("k")).select("doc_id", "key"))
    blocks = left.groupBy("key").agg(F.ceil(F.count("*") / SKETCHES).alias("g")).select(unplaced(F.col("key")).alias("k"), "g")
    placed = left.join(blocks, F.col("key") == F.col("k")).select("key", "g", unplaced(F.col("doc_id")).alias("d"), F.pmod(F.xxhash64("doc_id", F.lit(2)), F.col("g")).alias("at"))
    grid = placed.join(sketches, F.col("d") == F.col("doc_id")).select("key", "at", "doc_id", "sketch", F.explode(F.sequence(F.lit(0).cast("long"), F.col("g") - 1)).alias("other"))
    grid = grid.select("key", "at", "doc_id", "sketch", F.least("at", "other").alias("i"), F.greatest("at", "other").alias("j"))
    more = grid.groupBy("key", "i", "j").applyInArrow(_comparer(apart), "hub long, doc_id long")
    return links.unionByName(more).distinct()


def linked(sets: np.ndarray, sizes: np.ndarray, label: np.ndarray, num: int, den: int) -> list[tuple[int, int]]:
    """Links among these sets that join different labels: a forest of pairs with den * intersection >= num * union.

    Exact: shingles are ordered from rare to common, and sets that can reach the threshold share one of the first
    n - ceil(t n) + 1 of theirs. Documents of one label need no comparison. ``label`` is updated.
    """
    n = len(sizes)
    if n < 2 or not len(sets):
        return []
    kinds, token, often = np.unique(sets, return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(n), sizes)
    token = np.argsort(np.argsort(often, kind="stable"), kind="stable")[token]
    order = np.lexsort((token, owner))
    token = token[order]
    ends = np.cumsum(sizes)
    starts = ends - sizes
    prefix = np.where(sizes > 0, sizes - -(-num * sizes // den) + 1, 0)
    in_prefix = (np.arange(len(token)) - starts[owner]) < prefix[owner]
    head_token, head_owner = token[in_prefix], owner[in_prefix]
    by = np.lexsort((head_owner, head_token))
    head_token, head_owner = head_token[by], head_owner[by]
    post = np.searchsorted(head_token, np.arange(len(kinds) + 1))
    mark, links = np.zeros(len(kinds), bool), []
    for i in range(n):
        lists = [head_owner[post[t] : post[t + 1]] for t in token[starts[i] : starts[i] + prefix[i]]]
        near = np.concatenate(lists) if lists else np.zeros(0, np.int64)
        near = near[(near < i) & (label[near] != label[i])]
        near = np.unique(near)
        near = near[(den * np.minimum(sizes[near], sizes[i]) >= num * np.maximum(sizes[near], sizes[i]))]
        if not len(near):
            continue
        mark[token[starts[i] : ends[i]]] = True
        width = sizes[near]
        first = np.concatenate(([0], np.cumsum(width)))
        take = np.arange(first[-1]) + np.repeat(starts[near] - first[:-1], width)
        common = np.add.reduceat(mark[token[take]].astype(np.int64), first[:-1])
        mark[token[starts[i] : ends[i]]] = False
        for j in near[den * common >= num * (sizes[i] + width - common)]:
            if label[j] != label[i]:
                links.append((i, int(j)))
                label[label == label[i]] = label[j]
    return links


def _linker(size: int, num: int, den: int) -> Callable[[pa.Table], pa.Table]:
    def link(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        data, at = buffers(table["text"])
        parts = [shingle_sets(data, at[a : b + 1], size) for a, b in slices(at)]
        sets, sizes = (np.concatenate(x) for x in zip(*parts, strict=True))
        _, label = np.unique(table["label"].to_numpy(), return_inverse=True)
        node = table["node"].to_numpy()
        pairs = np.array(linked(sets, sizes, label, num, den), np.int64).reshape(-1, 2)
        return pa.table({"a": pa.array(node[pairs[:, 0]], pa.int64()), "b": pa.array(node[pairs[:, 1]], pa.int64())})

    return link


def near_duplicates(docs: DataFrame, words: int = 5, similarity: float | Fraction = 0.8, screened: bool = True) -> DataFrame:
    """Components of documents whose word-shingle sets have a Jaccard similarity of ``similarity`` or more.

    ``docs`` has ``doc_id`` and ``text``; other columns are ignored. Returns ``doc_id, n_shingles, component_id, kept``,
    a row for each row of ``docs``. Texts are lower-cased in A-Z and split at ASCII white space; with fewer words than
    ``words`` the whole sequence is the one shingle; null, empty and blank texts have none and link with nothing. Rows
    with a null ``doc_id`` link with nothing, have a null component and are kept. Repeated rows share one component.

    Documents with equal sets form a class and its smallest id stands for it. Classes meet by bands of a circulant
    MinHash; a bucket links its members to its smallest one and the rest by a forest, never all pairs, and only where the
    signatures, a byte a coordinate, are near enough that the pair or one through it may be a link. The candidate components so found
    are confirmed on full sets: first in blocks against a pivot, then, where a component is still in parts, in a grid
    of blocks (without ``screened`` buckets link to their smallest member whatever the signatures say: fewer jobs and less
    memory, the same result, but larger components to confirm), so that every pair in it meets in some task while no task holds more than two blocks. Sets are of 64-bit
    hashes of shingles; two classes are one if their sizes and two 64-bit sums over the set agree.
    """
    exact = Fraction(similarity).limit_denominator(10_000)
    num, den = exact.numerator, exact.denominator
    bands, rows = bands_for(float(exact))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    signed = cut(texts.mapInArrow(_signer(words, bands, rows), "doc_id long, n_shingles long, c1 long, c2 long, bands array<long>, sketch binary").drop(*[] if screened else ["sketch"]))
    usable = signed.where("n_shingles > 0 and doc_id is not null")
    sketch = ["sketch"] if screened else []
    classes = usable.groupBy("c1", "c2", "n_shingles").agg(F.min("doc_id").alias("rep"), F.max("doc_id").alias("top")).where("rep < top")
    classes = cut(classes.select(unplaced(F.col("c1")).alias("k1"), unplaced(F.col("c2")).alias("k2"), F.col("n_shingles").alias("k3"), "rep"))
    same = (F.col("c1") == F.col("k1")) & (F.col("c2") == F.col("k2")) & (F.col("n_shingles") == F.col("k3"))
    member = signed.join(classes, same, "left").select("doc_id", "n_shingles", F.coalesce("rep", "doc_id").alias("rep"), "bands", *sketch)
    keys = cut(member.where("n_shingles > 0 and doc_id = rep").select("doc_id", "bands", *sketch).distinct())
    candidate = components(_candidates(keys, differing(float(exact), bands * rows), int(CLOSE * bands * rows)) if screened else _hubs(keys).select("hub", "doc_id").distinct())
    sized = candidate.groupBy("component").agg(F.count("*").alias("members")).select(unplaced(F.col("component")).alias("k"), "members")
    placed = candidate.join(sized, F.col("component") == F.col("k")).select("node", "component", "members")
    found = cut(placed.join(texts.where("doc_id is not null"), F.col("node") == F.col("doc_id")).select("node", "component", "members", "text"))
    link, edge = _linker(words, num, den), "a long, b long"

    blocks = F.ceil(F.col("members") / BLOCK)
    own = found.select("node", "text", "component", F.pmod(F.xxhash64("node"), blocks).alias("i"))
    pivot = found.where(F.col("node") == F.col("component")).select("node", "text", "component", F.explode(F.sequence(F.lit(0), blocks - 1)).alias("i"))
    first = own.unionByName(pivot.where(F.pmod(F.xxhash64("node"), blocks) != F.col("i"))).withColumn("label", F.col("node"))
    star = cut(first.groupBy("component", "i").applyInArrow(link, edge))
    part = components(star)

    label = F.coalesce(F.col("part"), F.col("node"))
    parts = found.select("node", "component").distinct().join(part.select(F.col("node").alias("n"), F.col("component").alias("part")), F.col("node") == F.col("n"), "left").select("node", "component", label.alias("label"))
    parts = cut(parts)
    open_ = parts.groupBy("component").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("size")).where(f"lo < hi and size > {BLOCK}").select(unplaced(F.col("component")).alias("k"), F.ceil(F.sqrt("size") / 2.5).cast("long").alias("g"))
    rest = parts.join(open_, F.col("component") == F.col("k")).select("node", "component", "label", "g", F.pmod(F.xxhash64("node", F.lit(1)), F.col("g")).alias("at"))
    rest = rest.join(found.select(F.col("node").alias("n"), "text"), F.col("node") == F.col("n"))
    grid = rest.select("node", "text", "component", "label", "at", F.explode(F.sequence(F.lit(0).cast("long"), F.col("g") - 1)).alias("other"))
    grid = grid.select("node", "text", "component", "label", F.least("at", "other").alias("i"), F.greatest("at", "other").alias("j"))
    more = grid.groupBy("component", "i", "j").applyInArrow(link, edge)
    final = components(part.select(F.col("component").alias("a"), F.col("node").alias("b")).unionByName(more)).select(F.col("node").alias("n"), "component")
    ids = member.select("doc_id", "n_shingles", "rep").join(final, F.col("rep") == F.col("n"), "left")
    own_id = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "rep"))
    return ids.select("doc_id", "n_shingles", own_id.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
