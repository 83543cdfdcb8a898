"""Gibbs steps of many pairs at once: pairs of like length take each step together, very long ones pass over segments."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from pairsieve.llm.common import mix

JUMPS, FERTILITIES = 8, 4  # larger jumps and fertilities share the last class
#: Cells of a step that are worked on together, and source places from which on a pair is worked on alone.
STEP_CELLS, LONG = 48_000, 1_200
#: Numbers of all targets of pairs that are worked on together.
PADDED = 1_000_000
#: Known cells of a long pair that are kept from step to step.
HELD_CELLS = 1_000_000
_ZERO = np.zeros(1, np.int64)
#: Hash of the empty word, as Spark's xxhash64 has it.
NULL = -7444071767201028348
_ODD = np.uint64(0x9E3779B97F4A7C15)
_NEXT = np.minimum(np.arange(FERTILITIES + 1) + 1, FERTILITIES)

#: find(j, n): rows (below n), source places and gains in score of the cells of step j that the lexical counts know.
Find = Callable[[int, int], tuple[np.ndarray, np.ndarray, np.ndarray]]


class Facts:
    """Lexical and fertility counts of one direction as arrays by the hashes of words, small enough for each task."""

    def __init__(self, e: np.ndarray, f: np.ndarray, c: np.ndarray, words: np.ndarray, own: np.ndarray, jumps: np.ndarray, alpha: float):
        order = np.argsort(words)
        self.words, self.own = words[order], np.vstack([own[order], np.zeros((1, own.shape[1]))])  # the last: words not met before
        self.targets = np.unique(f)
        self.width = np.int64(len(self.targets) + 1)
        keys = np.searchsorted(self.words, e) * self.width + np.searchsorted(self.targets, f)
        order = np.argsort(keys)
        self.keys, self.gains = keys[order], np.log(c[order] + alpha) - np.log(alpha)
        self.jumps, self.alpha, self.vocabulary = jumps, alpha, max(1, len(self.targets))
        self._mark()

    def _mark(self) -> None:
        """A bit table of the keys, by which most cells are found to be unknown."""
        bits = max(16, min(24, len(self.keys).bit_length() + 4))
        self.shift = np.uint64(64 - bits)
        self.seen = np.zeros(1 << bits, bool)
        with np.errstate(over="ignore"):
            self.seen[(self.keys.astype(np.uint64) * _ODD) >> self.shift] = True

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "seen"}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self._mark()

    def source(self, h: np.ndarray) -> np.ndarray:
        return _place(self.words, h)

    def target(self, h: np.ndarray) -> np.ndarray:
        return _place(self.targets, h)

    def gain(self, e: np.ndarray, f: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of those of the cells that are known, and their gains."""
        keys = e * self.width + f
        at = np.minimum(np.searchsorted(self.keys, keys), max(0, len(self.keys) - 1))
        hit = np.flatnonzero(self.keys[at] == keys) if len(self.keys) else np.empty(0, np.int64)
        return hit, self.gains[at[hit]]


def _place(known: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Places in ``known``; its length for what is not in it."""
    if not len(known):
        return np.zeros(len(h), np.int64)
    at = np.minimum(np.searchsorted(known, h), len(known) - 1)
    return np.where(known[at] == h, at, len(known))


def _padded(values: np.ndarray, first: np.ndarray, size: np.ndarray, fill) -> np.ndarray:
    """A row a list of ``values``."""
    width = int(size.max(initial=0))
    inside = np.arange(width) < size[:, None]
    out = np.full((len(size), width), fill, values.dtype)
    out[inside] = values[(first[:, None] + np.arange(width))[inside]]
    return out


def log_jumps(jump: dict[int, int]) -> np.ndarray:
    n = np.array([jump.get(d, 0) for d in range(-JUMPS, JUMPS + 1)], float) + 0.5
    return np.log(n / n.sum())


def _jump_rows(lj: np.ndarray, n: int, places: np.ndarray, sign: int) -> np.ndarray:
    """What a step from each of ``places`` to all places adds (``sign`` -1: from all places to each); nothing from or to the empty word at 0."""
    d = np.clip(np.arange(n) - places[:, None], -JUMPS, JUMPS)
    t = lj[JUMPS + sign * d]
    t[:, 0] = -np.log(2 * JUMPS + 1)
    t[places == 0] = 0.0
    return t


def _noise(key: np.ndarray, j: int, n: int) -> np.ndarray:
    """Gumbel noise of each place of each pair, from the pair's key, the step and the place alone."""
    with np.errstate(over="ignore"):
        h = mix(mix(key + np.uint64(j + 1) * _ODD)[:, None] + np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xA0761D6478BD642F))
    return -np.log(-np.log(((h >> np.uint64(12)).astype(float) + 0.5) / 2.0**52))


def together(n_f: np.ndarray, links: np.ndarray, base: np.ndarray, ks: np.ndarray, find: Find, lj: np.ndarray | None, use_fert: bool, key: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """New links and scores of pairs of falling ``n_f``; ``base``: a row a pair, minus infinity beyond its places."""
    n = base.shape[1]
    a, best, rows = links.copy(), np.zeros(len(n_f)), np.arange(len(n_f))
    held = np.zeros(base.shape, np.int64)
    np.add.at(held, (np.repeat(rows, n_f), a[np.arange(a.shape[1]) < n_f[:, None]]), 1)
    if use_fert:
        grow = ks[:, :, _NEXT] - ks
        grow[:, 0] = 0.0  # the empty word has no fertility
    cur = base + np.take_along_axis(grow, np.minimum(held, FERTILITIES)[:, :, None], 2)[:, :, 0] if use_fert else base.copy()
    tables = [_jump_rows(lj, n, np.arange(n), sign) for sign in (1, -1)] if lj is not None and n <= LONG else None
    w_all, add_all = np.empty_like(cur), np.empty_like(cur)
    alive = np.searchsorted(-n_f, -np.arange(a.shape[1]))  # pairs that have step j

    def jump(w: np.ndarray, other: np.ndarray, sign: int) -> None:
        w += np.take(tables[sign < 0], other, axis=0, out=add_all[: len(w)], mode="clip") if tables else _jump_rows(lj, n, other, sign)

    def put(r: np.ndarray, i: np.ndarray, more: int) -> None:
        held[r, i] += more
        if use_fert:
            cur[r, i] = base[r, i] + grow[r, i, np.minimum(held[r, i], FERTILITIES)]

    for j in range(a.shape[1]):
        m = int(alive[j])
        r, w = rows[:m], w_all[:m]
        put(r, a[:m, j], -1)
        np.copyto(w, cur[:m])
        at, i, gain = find(j, m)
        w[at, i] += gain
        if lj is not None:
            if j:
                jump(w, a[:m, j - 1], 1)
            if j + 1 < a.shape[1]:
                jump(w, np.where(j + 1 < n_f[:m], a[:m, j + 1], 0), -1)
        to = w.argmax(axis=1)
        best[:m] += w[r, to]
        if key is not None:
            w += _noise(key[:m], j, n)
            to = w.argmax(axis=1)
        a[:m, j] = to
        put(r, to, 1)
    return a, best


def alone(n_f: int, links: np.ndarray, base: np.ndarray, ks: np.ndarray, find: Find, lj: np.ndarray | None, use_fert: bool) -> tuple[np.ndarray, float]:
    """The same for one long pair without noise: places out of reach of both neighbours differ by their own
    score alone, so the best of such a segment is found in it, and only few places are scored in full."""
    n = len(base)
    a, best = links.copy(), 0.0
    held = np.bincount(a[:n_f], minlength=n)
    if use_fert:
        grow = ks[:, _NEXT] - ks
        grow[0] = 0.0
        cur = base + grow[np.arange(n), np.minimum(held, FERTILITIES)]
    else:
        cur = base.copy()
    no_jump = -np.log(2 * JUMPS + 1)
    for j in range(n_f):
        old = a[j]
        held[old] -= 1
        if use_fert:
            cur[old] = base[old] + grow[old, min(held[old], FERTILITIES)]
        _, known, gain = find(j, 1)
        sides = [] if lj is None else [(int(x), sign) for x, sign in ((a[j - 1] if j else 0, 1), (a[j + 1] if j + 1 < n_f else 0, -1)) if x]
        parts, at = [_ZERO], 1
        for x in sorted(x for x, _ in sides):
            lo, hi = max(at, x - JUMPS), min(n, x + JUMPS + 1)
            if lo > at:
                parts.append([at + cur[at:lo].argmax()])
            if hi > lo:
                parts.append(np.arange(lo, hi))
            at = max(at, hi)
        if at < n:
            parts.append([at + cur[at:].argmax()])
        few = np.concatenate(parts)
        i = np.concatenate((few, known))
        w = cur[i]
        w[len(few) :] += gain  # these are scored twice if they are near; the gain makes the right one the larger
        for x, sign in sides:
            w += np.where(i == 0, no_jump, lj[np.clip(sign * (i - x), -JUMPS, JUMPS) + JUMPS])
        top = np.flatnonzero(w == w.max())
        k = top[i[top].argmin()]  # the first of equals
        best += float(w[k])
        a[j] = to = i[k]
        held[to] += 1
        if use_fert:
            cur[to] = base[to] + grow[to, min(held[to], FERTILITIES)]
    return a, best


def _chunks(n_e: np.ndarray, n_f: np.ndarray) -> Iterator[np.ndarray]:
    """Places of pairs of like length, the longest target first in each."""
    order = np.lexsort((n_f, n_e))
    size = n_e[order]
    at = 0
    while at < len(order):
        like = int(np.searchsorted(size, 1.25 * size[at] + 2, side="right"))
        rest = order[at:like][np.argsort(-n_f[order[at:like]], kind="stable")]
        while len(rest):
            # rows are padded to the longest source in a step, and to the longest target as a whole
            n = max(1, min(STEP_CELLS // int(size[like - 1] + 1), PADDED // int(max(1, n_f[rest[0]]))))
            yield rest[:n]
            rest = rest[n:]
        at = like


def diagonal(n_e: np.ndarray, n_f: np.ndarray) -> np.ndarray:
    """Source place (from 1) of each target word of all pairs, one after the other."""
    j = np.arange(int(n_f.sum())) - np.repeat(np.cumsum(n_f) - n_f, n_f)
    e, f = np.repeat(n_e, n_f), np.repeat(n_f, n_f)
    return np.minimum(e, j * e // np.maximum(f, 1) + 1)


def gathered(it: Iterator[pa.RecordBatch], rows: int = 40_000, words: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """The same rows in larger batches, as steps of many pairs cost little more than those of few."""
    held: list[pa.RecordBatch] = []

    def joined() -> pa.RecordBatch:
        return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for b in it:
        if b.num_rows:
            held.append(b)
        if sum(x.num_rows for x in held) >= rows or sum(len(x.column(c).flatten()) for x in held for c in ("eh", "fh")) >= words:
            yield joined()
            held = []
    if held:
        yield joined()


def listed(col: pa.Array, kind=np.int64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Values of a column of lists, and the first and the number of each row's."""
    off = col.offsets.to_numpy().astype(np.int64)
    return col.flatten().to_numpy(zero_copy_only=False).astype(kind, copy=False), off[:-1] - off[0], np.diff(off)


def pair_keys(pair_ids: np.ndarray, seed: int, number: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(mix(pair_ids.astype(np.int64).view(np.uint64) + np.uint64(seed) * _ODD) + np.uint64(number))


def resample(e: tuple, f: tuple, links: np.ndarray, facts: Facts, pair_key: np.ndarray | None, use_jump: bool, use_fert: bool) -> tuple[np.ndarray, np.ndarray]:
    """Links (in the order of the target words) and scores of all pairs, words (values, first, number) as hashes."""
    (eh, e_first, n_e), (fh, f_first, n_f) = e, f
    e_at, f_at = facts.source(eh), facts.target(fh)
    null = facts.source(np.array([NULL], np.int64))
    lj = facts.jumps if use_jump else None
    out, score = links.copy(), np.zeros(len(n_e))
    level = np.log(facts.alpha) - np.log(facts.own[:, 0] + facts.alpha * facts.vocabulary)
    fert = np.log(facts.own[:, 1:] + 0.5)
    for s in _chunks(n_e, n_f):
        words = np.concatenate([np.broadcast_to(null, (len(s), 1)), _padded(e_at, e_first[s], n_e[s], -1)], axis=1)
        base = np.where(words < 0, -np.inf, level[words])
        ks = fert[words]
        to = _padded(f_at, f_first[s], n_f[s], 0)
        start = _padded(links, f_first[s], n_f[s], 0)
        if len(s) == 1 and words.shape[1] > LONG and pair_key is None:
            a, best = alone(int(n_f[s[0]]), start[0], base[0], ks[0], _by_types(words[0], to[0], facts), lj, use_fert)
            a, best = a[None], np.array([best])
        else:
            a, best = together(n_f[s], start, base, ks, _by_cells(words, to, facts), lj, use_fert, None if pair_key is None else pair_key[s])
        inside = np.arange(a.shape[1]) < n_f[s][:, None]
        out[(f_first[s][:, None] + np.arange(a.shape[1]))[inside]] = a[inside]
        score[s] = best
    return out, score


def _by_cells(words: np.ndarray, to: np.ndarray, facts: Facts) -> Find:
    """Each step tries its cells against a bit table, and looks up what passes."""
    with np.errstate(over="ignore"):
        eh = np.where(words < 0, len(facts.words), words).astype(np.uint64) * (np.uint64(facts.width) * _ODD)
        fh = to.astype(np.uint64) * _ODD
    n, buffer = words.shape[1], np.empty_like(eh)

    def find(j: int, m: int):
        h = np.add(eh[:m], fh[:m, j, None], out=buffer[:m])
        np.right_shift(h, facts.shift, out=h)
        may = np.flatnonzero(facts.seen[h.view(np.int64)])
        r, i = np.divmod(may, n)
        hit, gain = facts.gain(words[r, i], to[r, j])  # beyond a pair's places the key is negative
        return r[hit], i[hit], gain

    return find


def _by_types(words: np.ndarray, to: np.ndarray, facts: Facts) -> Find:
    """The places of a source word are looked up once for each different target word."""
    order = np.argsort(words, kind="stable")
    types, first, count = np.unique(words[order], return_index=True, return_counts=True)
    known: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def find(j: int, m: int):
        f = int(to[j])
        if f not in known:
            if sum(len(x[0]) for x in known.values()) > HELD_CELLS:
                known.clear()
            hit, gain = facts.gain(types, np.full(len(types), f))
            n = count[hit]
            at = np.repeat(first[hit] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            known[f] = order[at], np.repeat(gain, n)
        return None, *known[f]

    return find


def by_given(i: np.ndarray, j: np.ndarray, gain: np.ndarray) -> Find:
    """The cells of one pair as they are."""
    order = np.argsort(j, kind="stable")
    i, j, gain = i[order], j[order], gain[order]

    def find(step: int, m: int):
        a, b = np.searchsorted(j, (step, step + 1))
        return np.zeros(b - a, np.int64), i[a:b], gain[a:b]

    return find


def link_counts(e: tuple, f: tuple, p: np.ndarray, i: np.ndarray, j: np.ndarray, adjacent: bool) -> list[tuple[np.ndarray, np.ndarray]]:
    """What the links (pair, source place, target place, from 0) count for: words linked, words with their
    fertility, and jumps (of ``adjacent`` target words only, or also over words without a link)."""
    (eh, e_first, n_e), (fh, f_first, n_f) = e, f
    at_e, at_f = e_first[p] + i, f_first[p] + j
    free = np.ones(len(fh), bool)
    free[at_f] = False
    lexical = np.append(eh[at_e], np.full(int(free.sum()), NULL)), np.append(fh[at_f], fh[free])
    fertility = eh, np.minimum(np.bincount(at_e, minlength=len(eh)), FERTILITIES)
    order = np.lexsort((i, j, p))
    p, i, j = p[order], i[order], j[order]
    new = np.flatnonzero(np.append(True, (p[1:] != p[:-1]) | (j[1:] != j[:-1]))) if len(p) else np.empty(0, np.int64)
    mean = np.add.reduceat(i, new) // np.diff(np.append(new, len(p))) if len(p) else new
    near = (p[new][1:] == p[new][:-1]) & ((j[new][1:] == j[new][:-1] + 1) | (not adjacent))
    jump = np.clip(np.diff(mean), -JUMPS, JUMPS)[near]
    return [lexical, fertility, (jump, np.zeros(len(jump), np.int64))]


def summed(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Different pairs of numbers and how often each is there."""
    ua, ia = np.unique(a, return_inverse=True)
    ub, ib = np.unique(b, return_inverse=True)
    code, c = np.unique(ia * max(1, len(ub)) + ib, return_counts=True)
    return ua[code // max(1, len(ub))], ub[code % max(1, len(ub))], c


def flat_links(links: np.ndarray, n_f: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """pair, source and target place (from 0) of links given as the source place (from 1; 0: none) of each target word."""
    p = np.repeat(np.arange(len(n_f)), n_f)
    j = np.arange(len(links)) - np.repeat(np.cumsum(n_f) - n_f, n_f)
    some = links > 0
    return p[some], links[some] - 1, j[some]
