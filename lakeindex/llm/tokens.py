"""Token ids of whole texts by a public tokenizer file, each distinct word encoded once a process."""

from __future__ import annotations

import gc
import json
import os
import re
from collections.abc import Iterator
from itertools import islice

import pyarrow as pa
import pyarrow.compute as pc

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Characters of text whose words are looked up together, words that a process remembers, and their greatest length.
CHUNK, REMEMBERED, LONGEST = 1 << 21, 700_000, 32
#: Words encoded by one call of the library.
JOINED = 50
#: A space beside other white space: there a pre-token may span the space.
_WIDE = re.compile(r" \s|\s ")
_ASCII_WIDE = tuple(x for c in "\t\n\v\f\r\x1c\x1d\x1e\x1f" for x in (f" {c}", f"{c} "))
_OTHER_SPACE = [c for c in map(chr, range(0x80, 0x3001)) if c.isspace()]


def _wide(text: str) -> bool:
    if "  " in text or any(x in text for x in _ASCII_WIDE):
        return True
    return not text.isascii() and any(x in text for x in _OTHER_SPACE) and _WIDE.search(text) is not None


def default_path(name: str) -> str:
    from lakeindex import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """Ids as little-endian unsigned 32-bit bytes, exactly those of ``encode(text, add_special_tokens=False)``.

    Where the file's pre-tokenizer is known never to let a token cross a blank, words are encoded apart and
    remembered: ``led`` (a word keeps the space before it; texts with wider white space are encoded whole) or
    ``dropped`` (white space vanishes). Any other file, and any text with an added token in it, is encoded whole.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        self.added = [t["content"] for t in spec.get("added_tokens") or []]
        before, norm = spec.get("pre_tokenizer") or {}, spec.get("normalizer")
        steps = before.get("pretokenizers") or []
        kinds = {x["type"] for x in (norm or {}).get("normalizers", [])}
        if norm is None and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space"):
            self.mode = "led"
        elif len(steps) == 2 and steps[0].get("behavior") == "Removed" and steps[0].get("invert") and r"[^\s" in json.dumps(steps[0]["pattern"]).replace("\\\\", "\\") and steps[1].get("type") == "ByteLevel" and not steps[1].get("add_prefix_space") and kinds <= {"NFC", "Replace", "Lowercase"}:
            self.mode = "dropped"
        else:
            self.mode = "whole"
        self.parting = self.tokenizer.token_to_id(self.added[0]) if self.added else -1
        if not self.added:
            self.mode = "whole"
        self.bare: dict[str, bytes] = {}
        self.marks = dict(zip(".,", self._encode([".", ","]), strict=True))
        self.spaced: dict[str, bytes] = {}

    def _encode(self, texts: list[str]) -> list[bytes]:
        import numpy as np

        return [np.asarray(e.ids, dtype="<u4").tobytes() for e in self.tokenizer.encode_batch(texts, add_special_tokens=False)]

    def _encode_words(self, words: list[str], lead: str) -> list[bytes]:
        """Many words at once: joined by an added token, at which the library parts its input before anything else."""
        import numpy as np

        out: list[bytes] = []
        for k in range(0, len(words), JOINED):
            part = words[k : k + JOINED]
            (e,) = self.tokenizer.encode_batch_fast([self.added[0].join([lead + w for w in part])], add_special_tokens=False)
            ids = np.asarray(e.ids, dtype="<u4")
            ends = np.flatnonzero(ids == self.parting)
            data = ids.tobytes()
            at = [0, *((ends + 1) * 4).tolist()]
            stop = [*(ends * 4).tolist(), len(data)]
            out += [data[a:b] for a, b in zip(at, stop, strict=True)]
        return out

    def _learn(self, known: dict[str, bytes], new: set[str], lead: str) -> dict[str, bytes]:
        """Ids of words not remembered yet. A word of letters and a mark is its letters' ids and the mark's: the
        pre-tokenizers part them. Where case is dropped, an ASCII word is its lower-case form."""
        got: dict[str, bytes] = {}
        same: list[tuple[str, str, str]] = []
        need: set[str] = set()
        fold = self.mode == "dropped"
        for w in new:
            stem, mark = (w[:-1], w[-1]) if w[-1:] in self.marks and w[:-1].isalpha() else (w, "")
            if fold and stem.isascii():
                stem = stem.lower()
            if stem != w:
                same.append((w, stem, mark))
            if stem not in known:
                need.add(stem)
        words = list(need)
        got = dict(zip(words, self._encode_words(words, lead), strict=True)) if words else {}
        for w, stem, mark in same:
            ids = got[stem] if stem in got else known[stem]
            got[w] = ids + self.marks[mark] if mark else ids
        if len(known) + len(got) > REMEMBERED:
            for w in list(islice(known, REMEMBERED // 2, None)):  # early words are the frequent ones
                del known[w]
        known.update((w, x) for w, x in got.items() if len(w) <= LONGEST)
        return got

    def _look_up(self, known: dict[str, bytes], words: list[str], lead: str) -> list[bytes]:
        found = list(map(known.get, words))
        missing = [i for i, x in enumerate(found) if x is None]
        if missing:
            got = self._learn(known, {words[i] for i in missing}, lead)
            for i in missing:
                found[i] = got[words[i]]
        return found  # type: ignore[return-value]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Each text's ids. Millions of short-lived strings and no cycles: the collector only costs time here."""
        collecting = gc.isenabled()
        gc.disable()
        try:
            return self._all(texts)
        finally:
            if collecting:
                gc.enable()

    def _all(self, texts: list[str]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        first, size = 0, 0
        for i, t in enumerate(texts):
            size += len(t)
            if size >= CHUNK or i == len(texts) - 1:
                out[first : i + 1] = self._chunk(texts[first : i + 1])
                first, size = i + 1, 0
        return out

    def _chunk(self, texts: list[str]) -> list[bytes]:
        out: list[bytes | None] = [None] * len(texts)
        whole = [i for i, t in enumerate(texts) if self.mode == "whole" or any(a in t for a in self.added) or (self.mode == "led" and _wide(t))]
        for i, ids in zip(whole, self._encode([texts[i] for i in whole]) if whole else [], strict=True):
            out[i] = ids
        rest = [i for i, x in enumerate(out) if x is None]
        words: list[str] = []
        ends = [0]
        firsts: list[str] = []
        for i in rest:
            p = (texts[i].replace("\n", " ") if self.mode == "dropped" else texts[i]).split(" ")
            if self.mode == "led":
                firsts.append(p[0])
                del p[0]
            words += p
            ends.append(len(words))
        if self.mode == "dropped":
            found = self._look_up(self.bare, words, "")
            for i, a, b in zip(rest, ends, ends[1:], strict=False):
                out[i] = b"".join(found[a:b])
        else:
            heads, found = self._look_up(self.bare, firsts, ""), self._look_up(self.spaced, words, " ")
            for i, head, a, b in zip(rest, heads, ends, ends[1:], strict=False):
                out[i] = head + b"".join(found[a:b])
        return out  # type: ignore[return-value]


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """This process's encoder of a file."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def chunks(texts: pa.Array) -> Iterator[tuple[int, list[str]]]:
    """Runs of texts of about ``CHUNK`` bytes, with the place of the first; null reads as empty.

    Only the run at hand is turned into Python strings.
    """
    size = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype("int64").cumsum()
    first = 0
    while first < len(texts):
        before = int(size[first - 1]) if first else 0
        last = max(first + 1, int(size.searchsorted(before + CHUNK, side="right")))
        yield first, [x or "" for x in texts.slice(first, last - first).to_pylist()]
        first = last
