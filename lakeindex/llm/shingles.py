"""Word shingles of Arrow text columns as 64-bit hashes, computed by numpy over whole buffers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
#: Bytes of text hashed at once; a longer document is hashed alone.
SLICE = 1 << 18


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=_U) * _U(0x9E3779B97F4A7C15))
_PLACE = mix(np.arange(1, 65, dtype=_U) * _U(0xD1B54A32D192ED03)) | _U(1)
_steps = np.zeros(0, _U)


def _scattered(n: int) -> np.ndarray:
    """A pseudo-random word for each of the first ``n`` places in a word."""
    global _steps
    if len(_steps) < n:
        _steps = mix(np.arange(1, max(n, SLICE) + 1, dtype=_U) * _U(0xA0761D6478BD642F))
    return _steps[:n]


def buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a text column and its n + 1 offsets; null reads as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks() if texts.num_chunks != 1 else texts.chunk(0)
    if texts.null_count:
        texts = texts.fill_null("")
    wide = pa.types.is_large_string(texts.type)
    _, offsets, data = texts.buffers()
    if not len(texts):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), at


def slices(at: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of documents of about ``SLICE`` bytes together."""
    first, n = 0, len(at) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(at, at[first] + SLICE, side="right")) - 1)
        yield first, min(last, n)
        first = min(last, n)


def words(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the documents at these offsets, A-Z folded, and how many each has.

    A word's hash adds up a mixed value of each byte and its place. Unlike a polynomial modulo 2^64 it has no known
    family of colliding strings.
    """
    raw = data[at[0] : at[-1]]
    ends, n = at - at[0], len(raw)
    if not n:
        return np.zeros(0, _U), np.zeros(len(at) - 1, np.int64)
    space = _SPACE[raw]
    edge = np.zeros(n + 1, bool)
    edge[ends] = True
    before = np.empty(n, bool)
    before[0] = True
    before[1:] = space[:-1]
    after = np.empty(n, bool)
    after[-1] = True
    after[:-1] = space[1:]
    start = np.flatnonzero(~space & (before | edge[:-1]))
    stop = np.flatnonzero(~space & (after | edge[1:]))
    if not len(start):
        return np.zeros(0, _U), np.zeros(len(at) - 1, np.int64)
    lead, gaps = start[0], np.diff(np.append(start, n))
    place = np.arange(n - lead)
    place -= np.repeat(start - lead, gaps)
    value = _scattered(int(gaps.max()))[place]
    value += _BYTE[_FOLD[raw[lead:]]]
    value ^= value >> _U(32)
    value *= _U(0xD6E8FEB86659FD93)
    np.cumsum(value, out=value)
    total = value[stop - lead]
    total[1:] -= value[start[1:] - lead - 1]
    hashed = mix(total + (stop - start + 1).astype(_U) * _PLACE[-1])
    return hashed, np.diff(np.searchsorted(start, ends))


def shingle_sets(data: np.ndarray, at: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Each document's set of ``size``-word shingles, sorted, one after the other, and the set sizes.

    A document with fewer words has its whole sequence as its one shingle; one without words has none.
    """
    hashed, count = words(data, at)
    first = np.concatenate(([0], np.cumsum(count)))
    n = len(hashed)
    whole = np.zeros(n, _U)
    for j in range(size):
        if n > j:
            whole[: n - j] += hashed[j:] * _PLACE[j]
    whole = mix(whole)
    found, sizes = [], np.zeros(len(count), np.int64)
    for d in np.flatnonzero(count):
        b, e = first[d], first[d + 1]
        if e - b >= size:
            s = np.sort(whole[b : e - size + 1])
            keep = np.empty(len(s), bool)
            keep[0] = True
            np.not_equal(s[1:], s[:-1], out=keep[1:])
            s = s[keep]
        else:
            with np.errstate(over="ignore"):
                s = mix((hashed[b:e] * _PLACE[: e - b]).sum(dtype=_U, keepdims=True) + _U(e - b) * _PLACE[-2])
        found.append(s)
        sizes[d] = len(s)
    return (np.concatenate(found) if found else np.zeros(0, _U)), sizes
