"""Token files of directly addressable codes: any token is read without decoding those before it."""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lakeindex.llm.common import cut, shared_folder
from lakeindex.llm.tokens import chunks, default_path, encoder

MAGIC = b"DACTOK01"
#: Bits of each chunk, bits between entries of a rank directory, and tokens that a file holds about.
WIDTH, STRIDE, TOKENS = 8, 512, 4_000_000
_ONES = np.array([bin(i).count("1") for i in range(256)], np.uint8)


def encode(ids: np.ndarray, doc_ids: np.ndarray, known: np.ndarray, lengths: np.ndarray) -> bytes:
    """A file: header, document ids, which of them are not null, document ends, and the levels of the code.

    Level 0 holds the low ``WIDTH`` bits of every id; where more follow, its bitmap has a one and the next level holds
    the next bits of just those ids. A directory gives the ones before every ``STRIDE`` bits, so the place of an id's
    next chunk is its rank among the ones.
    """
    rest, levels = ids.astype(np.uint32), []
    while True:
        more = rest >> WIDTH > 0
        bits = np.packbits(more, bitorder="little")
        padded = np.concatenate([bits, np.zeros(-len(bits) % (STRIDE // 8), np.uint8)])
        ones = _ONES[padded].reshape(-1, STRIDE // 8).sum(1, dtype=np.uint64)
        levels.append(((rest & (1 << WIDTH) - 1).astype(np.uint8), padded, np.concatenate([[0], np.cumsum(ones)]).astype("<u8")))
        if not more.any():
            break
        rest = rest[more] >> WIDTH
    parts = [MAGIC, struct.pack("<QQI", len(doc_ids), len(ids), len(levels)), doc_ids.astype("<i8").tobytes(), known.astype(np.uint8).tobytes(), np.cumsum(lengths).astype("<u8").tobytes()]
    for low, bits, ranks in levels:
        parts += [struct.pack("<Q", len(low)), low.tobytes(), bits.tobytes(), ranks.tobytes()]
    return b"".join(parts)


class TokenFile:
    """A file's documents and tokens, by place."""

    def __init__(self, data: bytes) -> None:
        if data[:8] != MAGIC:
            raise ValueError("not a token file")
        docs, self.n_tokens, n = struct.unpack_from("<QQI", data, 8)
        at = 28
        self.doc_ids = np.frombuffer(data, "<i8", docs, at)
        self.known = np.frombuffer(data, np.uint8, docs, at + 8 * docs).astype(bool)
        self.ends = np.frombuffer(data, "<u8", docs, at + 9 * docs).astype(np.int64)
        at += 17 * docs
        self.levels = []
        for _ in range(n):
            (size,) = struct.unpack_from("<Q", data, at)
            wide = -(-size // STRIDE)
            low = np.frombuffer(data, np.uint8, size, at + 8)
            bits = np.frombuffer(data, np.uint8, wide * STRIDE // 8, at + 8 + size)
            ranks = np.frombuffer(data, "<u8", wide + 1, at + 8 + size + len(bits))
            self.levels.append((low, bits, ranks))
            at += 8 + size + len(bits) + 8 * (wide + 1)

    def token(self, i: int) -> int:
        """The id at a place, by one rank a level."""
        value = 0
        for depth, (low, bits, ranks) in enumerate(self.levels):
            value |= int(low[i]) << WIDTH * depth
            if not bits[i >> 3] >> (i & 7) & 1:
                break
            block = i // STRIDE
            i = int(ranks[block]) + int(_ONES[bits[block * STRIDE // 8 : i >> 3]].sum()) + bin(int(bits[i >> 3]) & (1 << (i & 7)) - 1).count("1")
        return value

    def tokens(self) -> np.ndarray:
        """All ids."""
        out, where = np.zeros(self.n_tokens, np.uint32), np.arange(self.n_tokens)
        for depth, (low, bits, _) in enumerate(self.levels):
            out[where] |= low.astype(np.uint32) << np.uint32(WIDTH * depth)
            where = where[np.unpackbits(bits, count=len(low), bitorder="little").astype(bool)]
        return out

    def document(self, d: int) -> np.ndarray:
        """The ids of the d-th document."""
        return np.array([self.token(i) for i in range(int(self.ends[d - 1]) if d else 0, int(self.ends[d]))], np.uint32)


def _open(path: str) -> tuple[object, str]:
    from pyarrow import fs

    if path.startswith("file:") or "://" not in path:
        return fs.LocalFileSystem(), "/" + path.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(path)


def read_file(path: str) -> TokenFile:
    system, at = _open(path)
    with system.open_input_file(at) as file:  # type: ignore[attr-defined]
        return TokenFile(file.read())


def _writer(folder: str, path: str, end_id: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    end = end_id.to_bytes(4, "little")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, part, made = encoder(path), TaskContext.get().partitionId(), 0
        docs: list[int | None] = []
        coded: list[bytes] = []
        size = 0

        def flush() -> pa.RecordBatch:
            nonlocal docs, coded, size, made
            name = f"{folder}/{part:06d}-{made:05d}-{uuid.uuid4().hex}.dac"
            known = np.array([d is not None for d in docs])
            data = encode(np.frombuffer(b"".join(coded), "<u4"), np.array([d or 0 for d in docs], np.int64), known, np.array([len(c) // 4 for c in coded]))
            system, at = _open(name)
            system.create_dir(at.rsplit("/", 1)[0], recursive=True)  # type: ignore[attr-defined]
            with system.open_output_stream(at) as file:  # type: ignore[attr-defined]
                file.write(data)
            row = pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([made], pa.int32()), pa.array([name]), pa.array([len(docs)], pa.int64()), pa.array([size], pa.int64())], ["part", "seq", "file", "docs", "tokens"])
            docs, coded, size, made = [], [], 0, made + 1
            return row

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for first, texts in chunks(batch.column(1)):
                for d, c in zip(ids[first:], coder.encode(texts), strict=False):
                    docs.append(d)
                    coded.append(c + end)
                    size += len(c) // 4 + 1
                    if size >= TOKENS:
                        yield flush()
        if docs:
            yield flush()

    return write


def write_token_files(docs: DataFrame, folder: str, path: str | None = None, end_id: int = 1) -> DataFrame:
    """Writes the ids of all documents (``doc_id``, ``text``) in ascending order of id; returns the files written.

    Each text is encoded whole and closed with ``end_id``; a null text is empty, a null id comes first, repeated rows are
    written each. Other columns are ignored. ``folder`` is one that all executors see. The result, a row a file with its
    first token's place (``part, seq, file, docs, tokens, start``), is the only list of valid files: what a lost or
    repeated attempt has left is not in it, as every attempt writes under a name of its own.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ordered = texts.repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    files = cut(ordered.mapInArrow(_writer(folder, path or default_path("word_bpe_49k.json"), end_id), "part int, seq int, file string, docs long, tokens long"))
    parts = files.groupBy("part").agg(F.sum("tokens").alias("n"))
    parts = parts.select(F.col("part").alias("p"), (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("base"))
    inside = F.sum("tokens").over(Window.partitionBy("part").orderBy("seq")) - F.col("tokens")
    return files.withColumn("inside", inside).join(parts, F.col("part") == F.col("p")).select("part", "seq", "file", "docs", "tokens", (F.col("base") + F.col("inside")).alias("start"))


def _reader(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for name, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            file = read_file(name)
            data = memoryview(file.tokens().astype("<u4").tobytes())
            starts = np.concatenate([[0], file.ends[:-1]]).astype(np.int64)
            crc = [zlib.crc32(data[4 * a : 4 * b]) for a, b in zip(starts.tolist(), file.ends.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(file.doc_ids.astype(np.int64), mask=~file.known), pa.array(starts + start), pa.array(file.ends - starts), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])


def read_token_files(files: DataFrame) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` of each document, decoded from its file."""
    tasks = int(files.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return files.select("file", "start").repartition(tasks, "file").mapInArrow(_reader, "doc_id long, start long, n_tokens long, ids_crc32 long")


def new_folder(docs: DataFrame) -> str:
    """A fresh place for token files in the cluster's shared folder."""
    return f"{shared_folder(docs.sparkSession)}/tokens-{uuid.uuid4().hex}"
