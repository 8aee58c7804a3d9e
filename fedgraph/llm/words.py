"""Hashes of all words of a batch of texts, without a Python loop over words.

A word is a longest run of bytes outside 0x20 and 0x09-0x0D; as those are
single bytes in UTF-8 the pattern ``[^\\x20\\x09-\\x0D]+`` holds on bytes too.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_TABLE, _OTHER = (np.random.Generator(np.random.PCG64(seed)).integers(1, 2**64, (64, 256), np.uint64).ravel() for seed in (20240229, 20260331))
_PIECE = 1 << 19
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


@dataclass
class Words:
    """Words of several texts: ``hashes[first[i]:first[i+1]]`` are those of text i."""

    hashes: np.ndarray
    first: np.ndarray
    start: np.ndarray
    end: np.ndarray
    data: np.ndarray

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))


def text_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all texts and where each begins; a null is empty."""
    texts = texts.cast(pa.large_string()).fill_null("")
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = texts.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def split_words(texts: pa.Array, hashed: bool = True) -> Words:
    """Bounds and 64-bit hashes of the words of ``texts``."""
    raw, offsets = text_bytes(texts)
    n = len(raw)
    solid = ~_SPACE[raw]
    breaks = np.zeros(n + 1, bool)
    breaks[offsets] = True
    begins = solid.copy()
    begins[1:] &= ~solid[:-1] | breaks[1:n]
    ends = solid
    ends[:-1] &= ~solid[1:] | breaks[1:n]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    first = np.searchsorted(start, offsets)
    hashes = hash_spans(raw, start, end) if hashed else np.zeros(0, np.uint64)
    return Words(hashes, first, start, end, raw)


def hash_spans(raw: np.ndarray, start: np.ndarray, end: np.ndarray, second: bool = False) -> np.ndarray:
    """64-bit hashes of the byte strings between ``start`` and ``end`` (none empty); ``second`` is a hash that has nothing in common with the first."""
    table = _OTHER if second else _TABLE
    out = np.empty(len(start), np.uint64)
    lengths = end - start
    total = np.concatenate([[0], np.cumsum(lengths)])
    a = 0
    while a < len(start):  # pieces of bounded size; a longer word is a piece of its own
        b = max(a + 1, int(np.searchsorted(total, total[a] + _PIECE, "right")) - 1)
        size = lengths[a:b]
        at = (total[a:b] - total[a]).astype(np.int64)
        place = np.arange(total[b] - total[a], dtype=np.int64) - np.repeat(at, size)
        got = raw[np.repeat(start[a:b], size) + place]
        value = table[((place & 63) << 8) | got]
        if size.max() > 64:
            value = value * ((place >> 6).astype(np.uint64) * np.uint64(2) + np.uint64(1))
        out[a:b] = mix(np.add.reduceat(value, at) + size.astype(np.uint64))
        a = b
    return out


def spans(words: Words, i: np.ndarray, k: np.ndarray | int, base: int = 0x9E3779B97F4A7C15) -> np.ndarray:
    """The hash of the ``k`` words from word ``i`` on, for arrays of both.

    A rolling polynomial over 64-bit words: the cost doesn't depend on ``k``.
    """
    n = len(words.hashes)
    if not n:
        return np.zeros(0, np.uint64)
    power = np.full(n, base, np.uint64)
    power[0] = 1
    power = np.multiply.accumulate(power)
    inverse = np.full(n, pow(base, -1, 2**64), np.uint64)
    inverse[0] = 1
    inverse = np.multiply.accumulate(inverse)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(words.hashes * power, dtype=np.uint64)])
    return mix((sums[i + k] - sums[i]) * inverse[i])


def windows(words: Words, k: int, base: int = 0x9E3779B97F4A7C15) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, text, position) of every window of ``k`` consecutive words of one text."""
    count = np.diff(words.first)
    per_doc = np.maximum(count - k + 1, 0)
    doc = np.repeat(np.arange(len(count)), per_doc)
    pos = np.arange(len(doc)) - np.repeat(np.cumsum(per_doc) - per_doc, per_doc)
    return spans(words, words.first[doc] + pos, k, base), doc, pos


def parts(batches: Iterator[pa.RecordBatch], column: str, limit: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """The batches cut so that ``column`` holds about ``limit`` bytes in each (one row at least)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, offsets = text_bytes(batch.column(column))
        a = 0
        while a < batch.num_rows:
            b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + limit, "right")) - 1)
            yield batch.slice(a, b - a)
            a = b


def up_to(batches: Iterator[pa.RecordBatch], column: str, limit: int) -> Iterator[pa.RecordBatch]:
    """The first rows, as long as those before them hold less than ``limit`` bytes in ``column``."""
    for batch in parts(batches, column):
        if limit > 0:  # the rest is read, not held
            yield batch
            limit -= int(text_bytes(batch.column(column))[1][-1])
