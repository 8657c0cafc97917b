"""A miner of one projected subtree over few events: all right sequences are counted at once for each left one.

A subtree is a grid of the left sequences that grow from its root's by the right ones that do. The pairs that have a
sequence on a side are a row of bits, so a left sequence's supports with all right ones are a few operations on a
matrix of bits. Pairs stand in the row by their weights and classes, each kind from a word of its own, so a word's bits
weigh alike and a support is a product of the words' counts and weights. Nothing is decided for single patterns; closed runs
need that and have bits.py.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .bits import _Side
from .local import Settings, TooMany

#: Grids are for up to so many events, and for more than FEW pairs.
EVENTS, FEW = 32, 64
#: Bytes of the right sequences' bits that are held at once; the others are taken after them.
MEMORY = 64_000_000
#: Bytes of one operation on bits.
STRIP = 4_000_000
#: A left sequence that less than one in SHRUNK of the pairs have goes on over its own pairs, if they fill so many WORDS.
SHRUNK, WORDS = 4, 32
#: Before a grid hands back left sequences it has spent so many times the work of its rights, which are made anew for them.
AGAIN = 3
#: Results of a batch.
CHUNK = 50_000
LISTS = pa.list_(pa.int32())


def _entropy(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    n = a + b
    out = np.zeros(len(n))
    for x in (a, b):
        some = x > 0
        share = x[some] / n[some]
        out[some] -= share * np.log2(share)
    return out


def gains(p: np.ndarray, q: np.ndarray, pos: int, neg: int) -> np.ndarray:
    """score.gain_of() of arrays."""
    n = pos + neg
    p, q = p.astype(float), q.astype(float)
    whole = _entropy(np.array([float(pos)]), np.array([float(neg)]))
    return whole - (p + q) / n * _entropy(p, q) - (n - p - q) / n * _entropy(pos - p, neg - q)


class _Rows:
    """Where pairs stand in a row of bits, and what its words weigh."""

    def __init__(self, y: np.ndarray, w: np.ndarray) -> None:
        order = np.lexsort((y, w))
        y_, w_ = y[order], w[order]
        first = np.flatnonzero(np.r_[True, (y_[1:] != y_[:-1]) | (w_[1:] != w_[:-1])])
        n = np.diff(np.r_[first, len(order)])
        words = -(-n // 64)
        start = np.cumsum(words) - words
        self.at = np.empty(len(order), np.int64)
        self.at[order] = np.repeat(64 * start - first, n) + np.arange(len(order))
        self.words = int(words.sum())
        kind = np.float32 if w.sum() < 1 << 24 else np.float64  # whole numbers stay exact
        self.weigh = np.stack([np.repeat(w_[first], words), np.repeat(y_[first], words)], 1).astype(kind)

    def bits(self, members: np.ndarray) -> np.ndarray:
        mask = np.zeros(64 * self.words, np.uint8)
        mask[self.at[members]] = 1
        return np.packbits(mask, bitorder="little").view(np.uint64)

    def sums(self, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """How many pairs, and how many positive ones, each row of a matrix has."""
        got = np.bitwise_count(bits).astype(self.weigh.dtype) @ self.weigh
        return np.rint(got[:, 0]).astype(np.int64), np.rint(got[:, 1]).astype(np.int64)


class _Indexed(_Side):
    """A side that finds the next place of an event by a table, if it is small enough."""

    def _index(self, flat: np.ndarray, n: np.ndarray) -> None:
        super()._index(flat, n)
        self.flat = flat
        self._next: dict[int, np.ndarray] | None = {} if 4 * len(flat) * len(self.at) <= MEMORY else None

    def step(self, who: np.ndarray, place: np.ndarray, e: int) -> tuple[np.ndarray, np.ndarray]:
        if self._next is None or e not in self.at:
            return super().step(who, place, e)
        to = self._next.get(e)
        if to is None:
            at = self.at[e]
            to = self._next[e] = np.repeat(np.r_[at, len(self.flat)].astype(np.int32), np.diff(np.r_[-1, at, len(self.flat)]))
        found = to[place]
        ok = found < self.stop[who]
        return who[ok], found[ok] + 1

    def part(self, who: np.ndarray) -> _Indexed:
        """The side of some of the pairs."""
        n = (self.stop - self.start)[who].astype(np.int64)
        return _Indexed.of(self.flat[np.repeat(self.start[who] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))], n)


#: The pairs that have a sequence and the places behind it, for either side; None for a side that isn't asked for it.
At = list[tuple[np.ndarray, np.ndarray] | None]


class _Frame:
    """Some pairs, their places in a row, and over them the bits of some rights: ids are their numbers, rights who has them on the left side and on the right one."""

    def __init__(self, sides: tuple[_Indexed, _Indexed], y: np.ndarray, w: np.ndarray) -> None:
        self.sides, self.y, self.w, self.n = sides, y, w, len(y)
        self.rows = _Rows(y, w)
        self.ids = np.empty(0, np.int64)
        self.rights: list[np.ndarray | None] = [None, None]

    def step(self, at: At, e: int) -> At:
        return [x and s.step(*x, e) for s, x in zip(self.sides, at)]

    def bits(self, at: At) -> list[np.ndarray | None]:
        return [x and self.rows.bits(x[0]) for x in at]

    def part(self, who: np.ndarray, cand: np.ndarray) -> _Frame:
        """The frame of some of the pairs and rights."""
        out = _Frame(tuple(s.part(who) for s in self.sides), self.y[who], self.w[who])
        out.ids = self.ids[cand]
        strip = max(1, STRIP // (64 * (self.rows.words + out.rows.words)))
        for k in (0, 1):
            if self.rights[k] is None:
                continue
            out.rights[k] = new = np.empty((len(cand), out.rows.words), np.uint64)
            for i in range(0, len(cand), strip):
                old = np.unpackbits(self.rights[k][cand[i : i + strip]].view(np.uint8), axis=1, bitorder="little")
                mask = np.zeros((len(old), 64 * out.rows.words), np.uint8)
                mask[:, out.rows.at] = old[:, self.rows.at[who]]
                new[i : i + strip] = np.packbits(mask, axis=1, bitorder="little").view(np.uint64)
        return out


class GridSubtree:
    """mine() gives batches (pl, pr, p, q, gain); unfinished has (pl, pr, the numbers of its pairs, whether its right side may grow) beyond the budget. work counts about what visiting a pair costs there."""

    def __init__(self, left: _Indexed, right: _Indexed, y: np.ndarray, w: np.ndarray, settings: Settings) -> None:
        if settings.closed or settings.scheme == "basic":
            raise ValueError("grids are for runs that ask for all patterns, each once")
        self.s = settings
        self.p_min, self.q_min = settings.cutoffs
        self.either = settings.orientation == "either"
        self.canonical = self.either and settings.scheme == "canonical"
        self.top = _Frame((left, right), y.astype(np.int64), w.astype(np.int64))
        self.events = sorted({*left.at, *right.at})
        self.visited = self.emitted = self.cut_support = self.cut_bound = self.cut_tight = self.work = 0
        self.unfinished: list[tuple] = []

    def _places(self, pat: tuple[int, ...], side: int) -> At:
        """Where the pairs have a sequence of the pattern's left side (0) or right side (1)."""
        everyone = np.arange(self.top.n, dtype=np.int32)
        at: At = [(everyone, s.start) if self.either or k == side else None for k, s in enumerate(self.top.sides)]
        for e in pat:
            at = self.top.step(at, e)
        return at

    def _kept(self, c: np.ndarray, p: np.ndarray) -> np.ndarray:
        """Which supports may be a result's, or have results that grow from them."""
        few = c < self.s.min_sup
        cut = ~few & (p < self.p_min) & (c - p < self.q_min)
        self.cut_support += int(few.sum())
        self.cut_bound += int(cut.sum())
        return ~(few | cut)

    def _met(self, left: list, rights: list) -> np.ndarray:
        out = left[0] & rights[1]
        if self.either:
            out |= left[1] & rights[0]
        return out

    def _sums(self, frame: _Frame, left: list, cand: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Supports, and positive ones, of a left sequence with the frame's rights of numbers cand."""
        strip = max(1, STRIP // (8 * frame.rows.words))
        got = [frame.rows.sums(self._met(left, [x if x is None else x[cand[i : i + strip]] for x in frame.rights])) for i in range(0, len(cand), strip)]
        self.work += 4 + len(cand) * frame.rows.words // 1000
        return np.concatenate([x[0] for x in got]), np.concatenate([x[1] for x in got])

    def _hand_back(self, pl: tuple[int, ...], pr: tuple[int, ...], left: At, right: At, right_open: bool) -> None:
        met = self._met(self.top.bits(left), self.top.bits(right))
        here = np.unpackbits(met.view(np.uint8), bitorder="little")[self.top.rows.at].nonzero()[0]
        if int(self.top.w[here].sum()) >= self.s.min_sup:
            self.unfinished.append((pl, pr, here, right_open))

    def mine(self, pl: tuple[int, ...], pr: tuple[int, ...], right_open: bool, budget: float = float("inf")) -> Iterator[pa.RecordBatch]:
        """The results of the subtree, each once."""
        top, at = self.top, self._places(pl, 0)
        left = top.bits(at)
        most = max(1, MEMORY // (16 * top.rows.words))
        stack: list[tuple] = [(pr, self._places(pr, 1), None)]
        blocks = 0
        while stack:
            if blocks and self.work > budget:
                for seq, places, e in stack:
                    self._hand_back(pl, seq, at, places if e is None else top.step(places, e), right_open)
                return
            found: list[tuple] = []
            while stack and len(found) < most:
                seq, places, e = stack.pop()
                places = places if e is None else top.step(places, e)
                bits = top.bits(places)
                c, p = top.rows.sums(self._met(left, bits)[None])
                self.work += 10 + top.n // 500
                if not self._kept(c, p)[0]:
                    continue
                found.append((seq, bits, c[0], p[0]))
                if right_open and (self.s.max_len is None or len(pl) + len(seq) < self.s.max_len):
                    for e in self.events:
                        new = (*seq, e)
                        if not self.canonical or pl <= new or pl[: len(new)] == new:  # or else none that begins so is canonical
                            stack.append((new, places, e))
            blocks += 1
            found.sort(key=lambda x: x[0])
            names = [x[0] for x in found]
            top.ids = np.arange(len(names))
            top.rights = [np.stack([x[1][k] for x in found]) if found and found[0][1][k] is not None else None for k in (0, 1)]
            c, p = (np.array([x[k] for x in found], np.int64) for k in (2, 3))
            del found
            # what is left of the only block is a left sequence with all rights that begin with pr; of others, it would be some of them
            yield from self._lefts(pl, pr, at, names, c, p, right_open, max(budget, AGAIN * self.work) if blocks == 1 and not stack else float("inf"))
            top.rights = [None, None]

    def _lefts(self, pl: tuple[int, ...], pr: tuple[int, ...], at: At, names: list[tuple[int, ...]], c: np.ndarray, p: np.ndarray, right_open: bool, budget: float) -> Iterator[pa.RecordBatch]:
        """The results with the rights named, which are sorted; c and p are their supports with pl."""
        s, out = self.s, _Out(names, self.s)
        first = bisect_left(names, pl) if self.canonical else 0
        stack: list[tuple] = [(pl, self.top, at, None, np.arange(first, len(names)), c[first:], p[first:])]
        size = np.array([len(x) for x in names])
        while stack:
            if self.work > budget and stack[0][3] is not None:
                for seq, *_ in stack:
                    self._hand_back(seq, pr, self._places(seq, 0), self._places(pr, 1), right_open)
                break
            seq, frame, at, e, cand, c, p = stack.pop()
            at = at if e is None else frame.step(at, e)
            self.visited += len(cand)
            self.emitted += out.add(seq, frame.ids[cand], c, p)
            if s.max_patterns is not None and self.emitted > s.max_patterns:
                raise TooMany(f"more than {s.max_patterns} patterns in a subtree; raise max_patterns, min_sup or min_disc")
            if out.n >= CHUNK:
                yield out.batch()
            if s.max_len is not None:
                cand = cand[len(seq) + size[frame.ids[cand]] < s.max_len]
            if not len(cand):
                continue
            who = at[0][0] if at[1] is None else np.union1d(at[0][0], at[1][0])
            if len(who) * SHRUNK < frame.n and frame.rows.words >= WORDS:
                new = frame.part(who, cand)
                at = [x and ((i := np.searchsorted(who, x[0])).astype(np.int32), x[1] - a.start[x[0]] + b.start[i]) for x, a, b in zip(at, frame.sides, new.sides)]
                self.work += 10 + len(cand) * frame.rows.words // 100
                frame, cand = new, np.arange(len(cand))
            for e in self.events:
                now = frame.step(at, e)
                some = cand
                if self.canonical:
                    some = cand[np.searchsorted(frame.ids[cand], bisect_left(names, (*seq, e))) :]
                if not len(some) or not any(x and len(x[0]) for x in now):
                    continue
                nc, np_ = self._sums(frame, frame.bits(now), some)
                self.work += frame.n // 500
                kept = self._kept(nc, np_)
                if kept.any():
                    stack.append(((*seq, e), frame, at, e, some[kept], nc[kept], np_[kept]))
        if out.n:
            yield out.batch()


class _Out:
    """Results that are gathered for a batch."""

    def __init__(self, names: list[tuple[int, ...]], settings: Settings) -> None:
        self.names, self.s = pa.array([list(x) for x in names], LISTS), settings
        self._clear()

    def _clear(self) -> None:
        self.n, self.lefts, self.parts = 0, [], []

    def add(self, seq: tuple[int, ...], ids: np.ndarray, c: np.ndarray, p: np.ndarray) -> int:
        g = gains(p, c - p, self.s.pos, self.s.neg)
        if self.s.min_disc > 0:
            some = g >= self.s.min_disc - 1e-12
            ids, c, p, g = ids[some], c[some], p[some], g[some]
        if len(ids):
            self.lefts.append(list(seq))
            self.parts.append((ids, p, c - p, g))
            self.n += len(ids)
        return len(ids)

    def batch(self) -> pa.RecordBatch:
        of = pa.array(np.repeat(np.arange(len(self.lefts)), [len(x[0]) for x in self.parts]))
        ids, p, q, g = (np.concatenate([x[k] for x in self.parts]) for k in range(4))
        got = pa.RecordBatch.from_arrays([pa.array(self.lefts, LISTS).take(of), self.names.take(pa.array(ids)), pa.array(p), pa.array(q), pa.array(g)], names=["pl", "pr", "p", "q", "gain"])
        self._clear()
        return got


def grid(t: pa.Table, settings: Settings, pl: tuple[int, ...], pr: tuple[int, ...]) -> GridSubtree | None:
    """A grid over the pairs (left, right, label, w) of a subtree, or None where a miner of single patterns is meant.

    A root that was handed back by a grid may come behind its mirror while right sequences that grow from it don't; only a grid knows such.
    """
    if settings.closed or settings.scheme == "basic" or (t.num_rows <= FEW and (settings.orientation == "direct" or pl <= pr)):
        return None
    flat, n = [], []
    for c in (t.column("left").combine_chunks(), t.column("right").combine_chunks()):
        flat.append(c.flatten().to_numpy(zero_copy_only=False))
        n.append(pc.list_value_length(c).to_numpy(zero_copy_only=False).astype(np.int64))
    if len(np.unique(np.concatenate([np.unique(x) for x in flat]))) > EVENTS:
        return None
    left, right = (_Indexed.of(f, k) for f, k in zip(flat, n))
    return GridSubtree(left, right, t.column("label").to_numpy(), t.column("w").to_numpy(), settings)
