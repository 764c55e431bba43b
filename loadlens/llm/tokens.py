"""Byte-level BPE ids of Arrow string columns, by a tokenizer file, with whole pieces looked up once.

The pre-tokenizer of such files splits a text into pieces (words with their leading space, numbers,
symbols, white space, contractions) that are encoded independently. The split is done here for a
whole slice at once over character classes; each different piece goes through the tokenizer once per
worker and is kept by its hash. Texts that hold one of the file's special tokens go through the
tokenizer whole. ``tests/llm`` holds the ids against the tokenizer's own.
"""

from __future__ import annotations

import unicodedata

import numpy as np
import pyarrow as pa

from .words import slices, xxh64

SPACE, LETTER, NUMBER, OTHER = 0, 1, 2, 3
#: different pieces a worker keeps; beyond, it starts anew
KEPT_PIECES = 500_000
#: pieces that go to the tokenizer at once
AT_ONCE = 4000

# The code points with the Unicode property White_Space.
WHITE_SPACE = [9, 10, 11, 12, 13, 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]


def _classes() -> np.ndarray:
    table = np.full(0x110000, OTHER, np.uint8)
    for cp in range(0x110000):
        kind = unicodedata.category(chr(cp))[0]
        if kind == "L":
            table[cp] = LETTER
        elif kind == "N":
            table[cp] = NUMBER
    table[WHITE_SPACE] = SPACE
    return table


def piece_starts(chars: np.ndarray, classes: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Flags of the characters that begin a piece; ``first`` flags those that begin a text."""
    n = len(chars)
    if not n:
        return np.zeros(0, bool)
    kind = classes[chars]
    before, blank = np.roll(kind, 1), np.roll(chars == 32, 1)
    before[0], blank[0] = SPACE, False
    blank &= ~first
    space = kind == SPACE
    follows = np.append(~space[1:] & ~first[1:], False)
    start = np.where(space, first | (before != SPACE) | follows, first | ((kind != before) & ~blank))
    at = np.flatnonzero(start & (chars == 39))
    if len(at):
        one, two = (np.append(np.where(first, 0, chars), [0, 0, 0])[at + i] for i in (1, 2))
        short = np.isin(one, [ord(c) for c in "stmd"])
        long = ((one == ord("r")) & (two == ord("e"))) | ((one == ord("v")) & (two == ord("e"))) | ((one == ord("l")) & (two == ord("l")))
        for hit, size in ((at[short], 2), (at[long], 3)):
            start[hit + 1] = False
            rest = hit + size
            rest = rest[rest < n]
            start[rest] |= (kind[rest] == LETTER) & ~first[rest]
    return start


class Encoder:
    """ids of the texts of a column, kept in one worker."""

    _made: dict[str, Encoder] = {}

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.classes = _classes()
        self._clear()

    @classmethod
    def of(cls, path: str) -> Encoder:
        if path not in cls._made:
            cls._made[path] = cls(path)
        return cls._made[path]

    def _clear(self) -> None:
        self.keys, self.begin, self.size, self.ids = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint32)

    def _learn(self, keys: np.ndarray, pieces: list[str]) -> None:
        if len(self.keys) > KEPT_PIECES:
            self._clear()
        got = [x.ids for c in range(0, len(pieces), AT_ONCE) for x in self.tokenizer.encode_batch_fast(pieces[c : c + AT_ONCE], add_special_tokens=False)]
        size = np.array([len(x) for x in got], np.int64)
        begin = len(self.ids) + np.cumsum(size) - size
        self.ids = np.concatenate([self.ids, np.array([i for x in got for i in x], np.uint32)])
        where = np.searchsorted(self.keys, keys)
        self.keys, self.begin, self.size = (np.insert(a, where, b) for a, b in ((self.keys, keys), (self.begin, begin), (self.size, size)))

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows of a slice, offset of each row into them)."""
        raw = data.tobytes()
        chars = np.frombuffer(raw.decode("utf-8").encode("utf-32-le"), np.uint32)
        width = 1 + (chars >= 0x80).astype(np.int64) + (chars >= 0x800) + (chars >= 0x10000)
        place = np.concatenate([[0], np.cumsum(width)])
        begins = np.searchsorted(place, offsets)
        first = np.zeros(len(chars) + 1, bool)
        first[begins[:-1]] = True
        at = np.flatnonzero(piece_starts(chars, self.classes, first[:-1]))
        start, end = place[at], place[np.append(at[1:], len(chars))] if len(at) else at
        hashes, back = np.unique(xxh64(data, start, end - start, 0), return_inverse=True)
        sample = np.zeros(len(hashes), np.int64)
        sample[back] = np.arange(len(back))
        for _ in range(2):
            where = np.minimum(np.searchsorted(self.keys, hashes), max(len(self.keys) - 1, 0))
            new = self.keys[where] != hashes if len(self.keys) else np.ones(len(hashes), bool)
            if not new.any():
                break
            if len(self.keys) > KEPT_PIECES:
                self._clear()
                new[:] = True
            self._learn(hashes[new], [raw[start[i] : end[i]].decode("utf-8") for i in sample[new]])
        begin, size = (self.begin[where][back], self.size[where][back]) if len(at) else (at, at)
        total = int(size.sum())
        sums = np.concatenate([[0], np.cumsum(size)])
        ids = self.ids[np.repeat(begin - sums[:-1], size) + np.arange(total)] if total else np.zeros(0, np.uint32)
        ends = sums[np.searchsorted(start, offsets)]
        if any(t in raw for t in self.special):
            ids, ends = self._whole(raw, offsets, ids, ends)
        return ids, ends

    def _whole(self, raw: bytes, offsets: np.ndarray, ids: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rows = [ids[ends[i] : ends[i + 1]] for i in range(len(ends) - 1)]
        for i in range(len(rows)):
            text = raw[offsets[i] : offsets[i + 1]]
            if any(t in text for t in self.special):
                rows[i] = np.array(self.tokenizer.encode(text.decode("utf-8"), add_special_tokens=False).ids, np.uint32)
        return np.concatenate(rows), np.concatenate([[0], np.cumsum([len(r) for r in rows])])


def encoded(column: pa.Array, path: str, end_id: int) -> tuple[int, int, np.ndarray, np.ndarray]:
    """(first row, end row, ids with end_id after each row's, row offsets) of each slice of a column."""
    encoder = Encoder.of(path)
    for lo, hi, data, offsets in slices(column):
        ids, ends = encoder.encode(data, offsets)
        out = np.full(len(ids) + hi - lo, end_id, np.uint32)
        row = np.repeat(np.arange(hi - lo), np.diff(ends))
        out[np.arange(len(ids)) + row] = ids
        yield lo, hi, out, ends + np.arange(hi - lo + 1)
