"""Packing documents into fixed-length sequences: large pieces matched, small ones best-fit into the gaps."""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lakeindex.llm.common import cut, unplaced
from lakeindex.llm.tokens import chunks, default_path, encoder

CAPACITY = 2048
_END = (0).to_bytes(4, "little")
PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def cut_points(length: int, capacity: int) -> Iterable[tuple[int, int]]:
    """(start, length) of a document's pieces: all full but, at most, the first."""
    short = length % capacity or capacity
    return [(0, short), *((s, capacity) for s in range(short, length, capacity))]


def _piecer(path: str, capacity: int, with_ids: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def tokenize(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(path)
        for batch in batches:
            docs = batch.column(0).to_pylist()
            for first, texts in chunks(batch.column(1)):
                out: list[tuple] = []
                for doc, ids in zip(docs[first:], coder.encode(texts), strict=False):
                    ids += _END
                    for k, (start, length) in enumerate(cut_points(len(ids) // 4, capacity)):
                        part = ids[4 * start : 4 * (start + length)]
                        out.append((doc, k, start, length, zlib.crc32(part), *([part] if with_ids else [])))
                kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), *([pa.binary()] if with_ids else [])]
                names = ["doc_id", "piece", "start", "length", "ids_crc32", *(["ids"] if with_ids else [])]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)

    return tokenize


def pack_lengths(counts: dict[int, int], capacity: int) -> list[tuple[int, list[tuple[int, int]]]]:
    """Bins for so many pieces of each length: (number of like bins, [(length, pieces of it in each such bin)]).

    Pieces over a third of the capacity meet at most in pairs: the largest is matched with the largest that still
    fits. Smaller ones, from the largest on, go where they leave the least room, and open a bin where nothing has room.
    All of it works on counts, so its cost depends on the capacity and not on the number of pieces.
    """
    left = {k: n for k, n in counts.items() if n > 0}
    bins: list[tuple[int, list[tuple[int, int]]]] = []
    gaps: dict[int, list[tuple[int, list[tuple[int, int]]]]] = defaultdict(list)
    rooms: list[int] = []

    def put(number: int, content: list[tuple[int, int]], room: int) -> None:
        if room <= 0:
            bins.append((number, content))
            return
        if not gaps[room]:
            insort(rooms, room)
        gaps[room].append((number, content))

    def take(room: int) -> tuple[int, list[tuple[int, int]]]:
        group = gaps[room].pop()
        if not gaps[room]:
            rooms.remove(room)
        return group

    large = sorted(k for k in left if 3 * k > capacity)
    while large:
        a = large[-1]
        at = bisect_left(large, capacity - a + 1) - 1
        if at < 0:
            put(left[a], [(a, 1)], capacity - a)
            large.pop()
            continue
        b = large[at]
        if a == b:
            if left[a] >= 2:
                put(left[a] // 2, [(a, 2)], capacity - 2 * a)
            left[a] %= 2
            large.pop(at)
            if left[a]:
                at -= 1
                if at >= 0:
                    b = large[at]
                    put(1, [(a, 1), (b, 1)], capacity - a - b)
                    left[b] -= 1
                    if not left[b]:
                        large.pop(at)
                else:
                    put(1, [(a, 1)], capacity - a)
            continue
        pairs = min(left[a], left[b])
        put(pairs, [(a, 1), (b, 1)], capacity - a - b)
        for k in (a, b):
            left[k] -= pairs
            if not left[k]:
                large.remove(k)
    for size in sorted((k for k in left if 3 * k <= capacity), reverse=True):
        n = left[size]
        while n:
            at = bisect_left(rooms, size)
            if at == len(rooms):
                number, content, room = -(-n // (capacity // size)), [], capacity
            else:
                room = rooms[at]
                number, content = take(room)
            each = room // size
            full, rest = min(number, n // each), 0
            if full < number:
                rest = n - full * each
            if full:
                put(full, [*content, (size, each)], room - each * size)
            if rest:
                put(1, [*content, (size, rest)], room - rest * size)
            if (spare := number - full - bool(rest)) and content:
                put(spare, content, room)
            n -= full * each + rest
    return bins + [g for room in rooms for g in gaps[room]]


def _runs(bins: list[tuple[int, list[tuple[int, int]]]]) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, last rank, first sequence, pieces of it a bin, offset of the first in a bin)."""
    used: dict[int, int] = defaultdict(int)
    out, base = [], 0
    for number, content in bins:
        offset = 0
        for length, each in content:
            out.append((length, used[length], used[length] + number * each - 1, base, each, offset))
            used[length] += number * each
            offset += length * each
        base += number
    return out


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """Documents (``doc_id``, ``text``; other columns are ignored) as pieces of sequences of at most ``capacity`` tokens.

    A document is its ids and then id 0; a null or empty text is id 0 alone. Longer ones are cut into full pieces, the
    first of which may be shorter. Returns a row a piece: ``doc_id, piece, start, length, ids_crc32, sequence_id,
    offset`` (and ``ids``, little-endian 32-bit, where asked for). Sequences have no gaps between pieces. Null ids and
    repeated rows are packed like any others. Empty input gives no rows.

    Only how many pieces each length has (``capacity`` rows at most) comes to the driver, where the bins are laid out
    on counts. Each piece then finds its bin by its rank among those of its length. Ranks are counted in parts whose
    number follows the length's count, so that a length that many pieces share is not gathered.
    """
    spark = docs.sparkSession
    path = path or default_path("byte_bpe_50k.json")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    pieces = cut(texts.mapInArrow(_piecer(path, capacity, with_ids), PIECE + (", ids binary" if with_ids else "")))
    counts = {int(r["length"]): int(r["count"]) for r in pieces.groupBy("length").count().collect()}
    runs = spark.createDataFrame(_runs(pack_lengths(counts, capacity)), "len long, lo long, hi long, base long, each long, at long")
    parts = spark.createDataFrame([(k, -(-n // max(1024, int(n**0.5)))) for k, n in counts.items()], "len0 long, parts long")
    dealt = pieces.join(F.broadcast(parts), F.col("length") == F.col("len0")).withColumn("part", F.pmod(F.xxhash64("doc_id", "piece"), F.col("parts"))).drop("len0", "parts")
    before = dealt.groupBy("length", "part").agg(F.count("*").alias("n"))
    before = before.select(F.col("length").alias("len1"), unplaced(F.col("part")).alias("part1"), (F.sum("n").over(Window.partitionBy("length").orderBy("part")) - F.col("n")).alias("before"))
    inside = F.row_number().over(Window.partitionBy("length", "part").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = dealt.withColumn("inside", inside).join(before, (F.col("length") == F.col("len1")) & (F.col("part") == F.col("part1"))).withColumn("rank", F.col("before") + F.col("inside"))
    found = ranked.join(F.broadcast(runs), (F.col("length") == F.col("len")) & F.col("rank").between(F.col("lo"), F.col("hi")))
    step = F.col("rank") - F.col("lo")
    bin_ = F.col("base") + F.floor(step / F.col("each"))
    return found.select("doc_id", "piece", "start", "length", "ids_crc32", bin_.cast("long").alias("sequence_id"), (F.col("at") + F.col("length") * F.pmod(step, F.col("each"))).alias("offset"), *(["ids"] if with_ids else []))


def sequences(packed: DataFrame) -> DataFrame:
    """``sequence_id`` and its ids, from pieces packed ``with_ids``; a sequence has ``capacity`` ids at most."""
    parts = packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "doc_id", "piece", "ids"))).alias("p"))
    joined = F.aggregate("p", F.lit(b"").cast("binary"), lambda a, x: F.concat(a, x["ids"]))
    return parts.select("sequence_id", joined.alias("ids"), F.transform("p", lambda x: F.struct(x["doc_id"], x["piece"], x["offset"])).alias("pieces"))
