"""Words of a batch of texts as arrays: places and 64-bit hashes, without a Python object for each word.

Works on the UTF-8 bytes that Arrow hands over.  A word's hash is a polynomial in its
bytes modulo 2^64 with a fixed odd base, taken from running sums, then mixed with the
word's length; equal words have equal hashes wherever they stand.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from pairsieve.llm.common import mix

BASE = 0x9E3779B97F4A7C55
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_PUNCT = np.zeros(256, bool)
_PUNCT[[c for c in range(33, 127) if not chr(c).isalnum()]] = True
_powers = np.ones(1, np.uint64)
_inverse = np.ones(1, np.uint64)


def power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least ``n``."""
    global _powers, _inverse
    if len(_powers) < n:
        size = max(n, 1 << 20)
        up, down = np.full(size, BASE, np.uint64), np.full(size, pow(BASE, -1, 2**64), np.uint64)
        up[0] = down[0] = 1
        _powers, _inverse = np.cumprod(up), np.cumprod(down)
    return _powers, _inverse


def text_batches(it: Iterator[pa.RecordBatch], rows: int = 1024, size: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in slices of at most ``rows`` rows and about ``size`` bytes of text (a longer text stands alone)."""
    for b in it:
        col = b.column("text")
        off = np.frombuffer(col.buffers()[1], np.int64 if pa.types.is_large_string(col.type) else np.int32)[col.offset : col.offset + len(col) + 1]
        at = 0
        while at < b.num_rows:
            to = min(at + rows, max(at + 1, int(np.searchsorted(off, int(off[at]) + size, side="right")) - 1), b.num_rows)
            yield b.slice(at, to - at)
            at = to


@dataclass
class Words:
    data: np.ndarray  # bytes of all texts (lower-cased if asked)
    raw: np.ndarray  # bytes as they are
    texts: np.ndarray  # byte where each text begins, and the end
    starts: np.ndarray  # first byte of each word
    ends: np.ndarray  # byte after each word
    first: np.ndarray  # first word of each text, and the end
    sums: np.ndarray | None = None

    def hashes(self, longest: int | None = None) -> np.ndarray:
        """Hash of each word, or of its first ``longest`` bytes."""
        up, down = power_tables(len(self.data) + 1)
        if self.sums is None:
            self.sums = np.zeros(len(self.data) + 1, np.uint64)
            np.cumsum((self.data.astype(np.uint64) + np.uint64(1)) * up[: len(self.data)], out=self.sums[1:])
        ends = self.ends if longest is None else np.minimum(self.ends, self.starts + longest)
        h = (self.sums[ends] - self.sums[self.starts]) * down[self.starts]
        return mix(h ^ ((ends - self.starts).astype(np.uint64) << np.uint64(1)))


def split_words(texts: pa.Array, lower: bool = True, strip: bool = False) -> Words:
    """Words of each text; with ``strip`` without punctuation at their ends (words of nothing else stay)."""
    wide = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    off = np.frombuffer(texts.buffers()[1], wide)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    held = texts.buffers()[2]
    raw = np.frombuffer(held, np.uint8)[off[0] : off[-1]] if held is not None and off[-1] > off[0] else np.empty(0, np.uint8)
    off = off - off[0]
    data = _LOWER[raw] if lower else raw
    word = ~_BLANK[raw]
    begin, end = word.copy(), word.copy()
    if len(raw):
        begin[1:] &= ~word[:-1]
        end[:-1] &= ~word[1:]
        full = off[1:] > off[:-1]
        at, last = off[:-1][full], off[1:][full] - 1
        begin[at] |= word[at]
        end[last] |= word[last]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
    first = np.searchsorted(starts, off)
    if strip and len(starts):
        solid = np.flatnonzero(word & ~_PUNCT[raw])
        if len(solid):
            a = np.searchsorted(solid, starts)
            z = np.searchsorted(solid, ends) - 1
            some = (a < len(solid)) & (z >= a)
            starts = np.where(some, solid[np.minimum(a, len(solid) - 1)], starts)
            ends = np.where(some, solid[np.maximum(z, 0)] + 1, ends)
    return Words(data, raw, off, starts, ends, first)


class Lookup:
    """Membership of hashes in a sorted array: a bit table first, then a search for what passes it."""

    def __init__(self, keys: np.ndarray):
        self.keys = np.sort(keys.astype(np.uint64))
        self.shift = np.uint64(64 - 20)
        self.table = np.zeros(1 << 20, bool)
        self.table[self.keys >> self.shift] = True

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash in ``keys``, or -1."""
        out = np.full(len(h), -1, np.int64)
        if len(self.keys):
            may = np.flatnonzero(self.table[h >> self.shift])
            at = np.minimum(np.searchsorted(self.keys, h[may]), len(self.keys) - 1)
            out[may] = np.where(self.keys[at] == h[may], at, -1)
        return out
