"""Token ids of whole texts by public tokenizer files, with a cache of piece encodings.

Both vocabularies cut a text into pieces (words, digits, punctuation, blanks) before
they merge, and never merge across pieces, so a text's ids are those of its pieces.
Texts of Latin letters are cut here, by the same rule, on arrays of code points: a whole
batch at once, without a Python object for a piece.  A piece is looked up by a 64-bit
hash in a table of bounded size; pieces not in it are encoded by the library, many
in one call, and kept (with two million entries the odds that 10^9 different pieces
meet a wrong entry are about 1 in 10,000).  Other texts (other scripts, decomposed accents,
strings of special tokens) are encoded whole.  Either way the ids are the library's for
the whole text.
"""

from __future__ import annotations

import os
import unicodedata
from functools import lru_cache

import numpy as np
import regex

from pairsieve.llm.common import mix
from pairsieve.llm.vectors import power_tables

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Characters on which all Unicode versions agree; U+0130 has no lower case of one character.
_PLAIN = regex.compile(r"[\x00-įı-ſ]*")
_BLANK = regex.compile(r"\s")
# classes of the plain characters, and of what stands outside a text
OTHER, LETTER, DIGIT, BLANK, EDGE = range(5)
_CLASS = np.array([LETTER if regex.match(r"\p{L}", c) else DIGIT if regex.match(r"\p{N}", c) else BLANK if _BLANK.match(c) else OTHER for c in map(chr, range(0x180))], np.uint8)
#: Endings that are pieces of their own after an apostrophe (fixed values).
_SHORT, _LONG = "stmd", ("re", "ve", "ll")
#: Characters of a text that are cut at once.
CHUNK = 4_000_000


def vocabulary_path(name: str) -> str:
    from pairsieve import _tokenizer_assets

    return _tokenizer_assets.path(name)


class PieceTable:
    """Hash -> ids of a piece: open addressing over arrays, cleared when it holds ``limit`` pieces."""

    def __init__(self, limit: int):
        self.limit = limit
        self.mask = np.uint64((1 << (2 * limit).bit_length()) - 1)
        self.clear()

    def clear(self) -> None:
        self.slots = np.full(int(self.mask) + 1, -1, np.int32)
        self.keys = np.empty(1024, np.uint64)
        self.off = np.zeros(1025, np.int64)
        self.pool = np.empty(4096, np.uint32)
        self.size = 0

    def find(self, h: np.ndarray) -> np.ndarray:
        """Entry of each hash, or -1."""
        out = np.full(len(h), -1, np.int32)
        at, slot = np.arange(len(h)), h & self.mask
        while len(at):
            e = self.slots[slot.astype(np.int64)]
            some = e >= 0
            same = some & (self.keys[np.maximum(e, 0)] == h[at])
            out[at[same]] = e[same]
            on = some & ~same
            at, slot = at[on], (slot[on] + np.uint64(1)) & self.mask
        return out

    def add(self, h: np.ndarray, n: np.ndarray, ids: np.ndarray) -> None:
        """New and different hashes with ``n`` ids each."""
        new = self.size + len(h)
        if new > len(self.keys):
            self.keys = np.resize(self.keys, max(new, 2 * len(self.keys)))
            self.off = np.resize(self.off, len(self.keys) + 1)
        used = int(self.off[self.size])
        if used + len(ids) > len(self.pool):
            self.pool = np.resize(self.pool, max(used + len(ids), 2 * len(self.pool)))
        self.keys[self.size : new] = h
        self.off[self.size + 1 : new + 1] = used + np.cumsum(n)
        self.pool[used : used + len(ids)] = ids
        entry = np.arange(self.size, new, dtype=np.int32)
        self.size = new
        slot = (h & self.mask).astype(np.int64)
        while len(entry):
            free = self.slots[slot] < 0
            self.slots[slot[free]] = entry[free]
            lost = self.slots[slot] != entry
            entry, slot = entry[lost], (slot[lost] + 1) & int(self.mask)

    def ids(self, entries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of the entries one after another, how many each has)."""
        n = self.off[entries + 1] - self.off[entries]
        first = np.cumsum(n) - n
        return self.pool[np.arange(int(n.sum())) + np.repeat(self.off[entries] - first, n)], n


class CachedTokenizer:
    """encode_batch(texts): ids of each whole text as little-endian unsigned 32-bit integers.

    ``literal``: the strings of special tokens are ordinary text.
    """

    def __init__(self, path: str, literal: bool = False, limit: int = 2_000_000):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = literal
        self.special = [] if literal else [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        ids = self.tokenizer.encode("a\nb", add_special_tokens=False).ids
        # the byte-level kind has an id for a line break, which then parts joined pieces; the other kind marks the ends of words
        self.byte_level = len(ids) == 3
        if self.byte_level:
            self.edge = np.zeros(0, bool)
            self.line_break = ids[1]
        else:
            self.edge = np.zeros(self.tokenizer.get_vocab_size(), bool)
            self.edge[[i for t, i in self.tokenizer.get_vocab().items() if t.endswith("</w>")]] = True
        self.table = PieceTable(limit)

    def _whole(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.uint32)

    def _learn(self, hashes: np.ndarray, wanted: list[str]) -> None:
        """Encodes pieces in one call and keeps them."""
        odd = np.array([len(p) > 64 or (self.byte_level and (not p.strip() or _BLANK.search(p, 1) is not None)) for p in wanted], bool)
        usual = [p for p, o in zip(wanted, odd.tolist(), strict=True) if not o]
        ids = np.array(self.tokenizer.encode_batch_fast([("\n" if self.byte_level else " ").join(usual)], add_special_tokens=False)[0].ids if usual else [], np.uint32)
        if self.byte_level:
            breaks = ids == self.line_break
            ends = np.append(np.flatnonzero(breaks), len(ids)) - np.arange(int(breaks.sum()) + 1)
            ids = ids[~breaks]
        else:
            ends = np.flatnonzero(self.edge[ids]) + 1
        if usual and len(ends) == len(usual):
            self.table.add(hashes[~odd], np.diff(ends, prepend=0), ids)
        else:
            odd[:] = True
        each = [self._whole(wanted[i]) for i in np.flatnonzero(odd).tolist()]
        if each:
            self.table.add(hashes[odd], np.array([len(x) for x in each], np.int64), np.concatenate(each))

    def _plain(self, text: str) -> bool:
        """Whether this class cuts ``text`` as the library does."""
        if self.special and any(x in text for x in self.special):
            return False
        return text.isascii() or (_PLAIN.fullmatch(text) is not None and unicodedata.is_normalized("NFC", text))

    def _starts(self, code: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(first character of each piece, class of each character); ``edges``: where texts begin, and the end."""
        kind = _CLASS[code]
        before, after = np.empty_like(kind), np.empty_like(kind)
        before[1:], after[:-1] = kind[:-1], kind[1:]
        before[edges[:-1]], after[edges[1:] - 1] = EDGE, EDGE
        blank = kind == BLANK
        if self.byte_level:
            # a space begins the piece that follows it; of a run of blanks the last stands apart, unless the text ends
            spaced = np.zeros(len(code), bool)
            spaced[1:] = code[:-1] == 32
            spaced[edges[:-1]] = False
            start = np.where(blank, (before != BLANK) | ((after != BLANK) & (after != EDGE)), (before != kind) & ~spaced)
            free = (before != OTHER) & ~spaced
        else:
            start = ~blank & ((before != kind) | (kind == DIGIT))
            free = before != OTHER
        mark = np.flatnonzero((code == 39) & free & (after == LETTER))
        if len(mark):
            stop = edges[np.searchsorted(edges, mark, side="right")]
            one = code[mark + 1]
            two = code[np.minimum(mark + 2, len(code) - 1)]
            short = np.isin(one, [ord(c) for c in _SHORT])
            long = np.zeros(len(mark), bool)
            for a, b in _LONG:
                long |= (one == ord(a)) & (two == ord(b)) & (mark + 2 < stop)
            for at, width, last in ((mark[short], 2, stop[short]), (mark[long & ~short], 3, stop[long & ~short])):
                start[at + 1] = False
                next_ = (at + width)[at + width < last]
                start[next_[kind[next_] == LETTER]] = True
        return np.flatnonzero(start), kind

    def _cut(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of plain, non-empty texts one after another, where each ends)."""
        whole = "".join(texts)
        if not self.byte_level:
            whole = whole.lower()
        code = np.frombuffer(whole.encode("utf-32-le"), np.uint32)
        edges = np.cumsum([0, *map(len, texts)])
        first, kind = self._starts(code, edges)
        last = np.append(first[1:], len(code))
        if not self.byte_level:  # blanks belong to no piece, so a piece ends at the next blank or text
            cut = np.flatnonzero(kind == BLANK)
            at = np.searchsorted(cut, first)
            last = np.minimum(last, np.append(cut, len(code))[at])
        last = np.minimum(last, edges[np.searchsorted(edges, first, side="right")])
        up, down = power_tables(len(code) + 1)
        sums = np.zeros(len(code) + 1, np.uint64)
        np.cumsum((code + np.uint64(1)) * up[: len(code)], out=sums[1:])
        h = mix((sums[last] - sums[first]) * down[first] ^ ((last - first).astype(np.uint64) << np.uint64(1)))
        entry = self.table.find(h)
        missed = np.flatnonzero(entry < 0)
        if len(missed):
            new, one = np.unique(h[missed], return_index=True)
            if self.table.size + len(new) > self.table.limit:
                self.table.clear()
                missed = np.arange(len(h))
                new, one = np.unique(h, return_index=True)
            one = missed[one]
            self._learn(new, [whole[a:z] for a, z in zip(first[one].tolist(), last[one].tolist(), strict=True)])
            entry[missed] = self.table.find(h[missed])
        ids, n = self.table.ids(entry)
        upto = np.append(0, np.cumsum(n))
        return ids, upto[np.searchsorted(first, edges[1:])]

    def _parts(self, text: str) -> list[str]:
        """``text`` in parts of about CHUNK characters, cut at spaces after another character."""
        out, at = [], 0
        while len(text) - at > CHUNK:
            to = at + CHUNK
            while to < len(text) and not (text[to] == " " and not text[to - 1].isspace()):
                to += 1
            out.append(text[at:to])
            at = to
        return [*out, text[at:]] if at < len(text) else out

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        plain = []
        for k, t in enumerate(texts):
            if t and not self._plain(t):
                out[k] = self._whole(t).astype("<u4").tobytes()
            elif len(t) > CHUNK:
                out[k] = b"".join(self._cut([p])[0].astype("<u4").tobytes() for p in self._parts(t))
            elif t:
                plain.append(k)
        if plain:
            ids, ends = self._cut([texts[k] for k in plain])
            raw, at = ids.astype("<u4").tobytes(), 0
            for k, to in zip(plain, (4 * ends).tolist(), strict=True):
                out[k] = raw[at:to]
                at = to
        return out

    def encode(self, text: str) -> bytes:
        return self.encode_batch([text])[0]


@lru_cache(maxsize=4)
def tokenizer(path: str, literal: bool = False) -> CachedTokenizer:
    """One for each Python worker, reused by its tasks."""
    return CachedTokenizer(path, literal)
