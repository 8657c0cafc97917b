"""A depth-first miner of one projected subtree over bit sets, for patterns that a good share of the subtree's pairs have.

A pair has a pattern if one of its sides has the left sequence and the other the right one, so the supporting pairs of a
pattern are ands and ors of the pairs that have either sequence on either side. Those sets are made once for each
sequence, and there are far fewer sequences than patterns.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator, Sequence
from itertools import chain

import numpy as np

from ..functions.score import gain_of
from .local import Pair, Settings, Subtree, TooMany, _ends

#: For either side of all pairs, those that have a sequence, and the places behind its leftmost embedding.
Places = tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]
#: Bytes of sets, and of places, that a subtree remembers; what it has forgotten is made again.
MEMORY = 100_000_000
#: Pairs whose gaps are looked at one by one, before what they share is asked of all pairs.
LOOKED_AT = 12
#: A pattern that less than one in SHRUNK of a subtree's pairs have is mined over its own pairs.
SHRUNK = 64
#: Up to FEW pairs are mined one by one; so are more of them if the least support is less than one in DENSE, or less than
#: LEAST: a pattern costs here what all events cost, and there what its pairs do.
FEW, DENSE, LEAST = 64, 100, 16
#: Over so few events that is little, whatever share of the pairs the least support is.
EVENTS = 8


def subtree(pairs: Sequence[Pair], settings: Settings) -> Subtree | BitSubtree:
    """A miner of the subtree that these pairs support."""
    if len(pairs) > FEW and settings.min_sup >= LEAST and (sum(x[3] for x in pairs) <= DENSE * settings.min_sup or len(set().union(*chain.from_iterable(x[:2] for x in pairs))) <= EVENTS):
        return BitSubtree(pairs, settings)
    return Subtree(pairs, settings)


def _bits(members: np.ndarray, n: int) -> int:
    """A set of pairs as an integer, pair i its bit i."""
    mask = np.zeros(n, np.uint8)
    mask[members] = 1
    return int.from_bytes(np.packbits(mask, bitorder="little").tobytes(), "little")


def members(bits: int, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(bits.to_bytes(-(-n // 8), "little"), np.uint8), bitorder="little", count=n).nonzero()[0]


class _Side:
    """One side of all pairs in a row: where each pair ends, and where each event is."""

    def __init__(self, seqs: Sequence[Sequence[int]]) -> None:
        n = np.fromiter(map(len, seqs), np.int64, len(seqs))
        self._index(np.fromiter((e for s in seqs for e in s), np.int32, int(n.sum())), n)

    @classmethod
    def of(cls, flat: np.ndarray, n: np.ndarray) -> _Side:
        """From all events in a row and how many each pair has."""
        out = cls.__new__(cls)
        out._index(flat, n)
        return out

    def _index(self, flat: np.ndarray, n: np.ndarray) -> None:
        self.stop = np.cumsum(n).astype(np.int32)
        self.start = (self.stop - n).astype(np.int32)
        order = np.argsort(flat, kind="stable").astype(np.int32)
        events, first = np.unique(flat[order], return_index=True)
        self.at = dict(zip(events.tolist(), np.split(order, first[1:])))
        self._last: dict[int, np.ndarray] = {}

    def last(self, e: int) -> np.ndarray:
        """The last place of an event in each pair, -1 where it isn't."""
        got = self._last.get(e)
        if got is None:
            got, at = np.full(len(self.stop), -1, np.int32), self.at[e]
            who = np.searchsorted(self.stop, at, side="right")
            end = np.append(who[1:] != who[:-1], True)
            got[who[end]] = at[end]
            if 4 * len(got) * (len(self._last) + 1) <= MEMORY:
                self._last[e] = got
        return got

    def goes_on(self, who: np.ndarray, place: np.ndarray, e: int) -> np.ndarray:
        """The pairs of `who` that have an e from `place`."""
        return who[self.last(e)[who] >= place] if e in self.at else who[:0]

    def step(self, who: np.ndarray, place: np.ndarray, e: int) -> tuple[np.ndarray, np.ndarray]:
        """Of pairs `who` that go on from `place`, those with an e there and the place behind it."""
        at = self.at.get(e)
        if at is None:
            return who[:0], place[:0]
        i = np.searchsorted(at, place)
        found = at[np.minimum(i, len(at) - 1)]
        ok = (i < len(at)) & (found < self.stop[who])
        return who[ok], found[ok] + 1


class BitSubtree:
    """As Subtree: mine() gives the results, unfinished what is left beyond the budget. work counts about what visiting a pair costs there."""

    def __init__(self, pairs: Sequence[Pair], settings: Settings) -> None:
        # short pairs first: they let fewer events into a gap
        self.pairs, self.s = sorted(pairs, key=lambda x: len(x[0]) + len(x[1])), settings
        self.n = len(self.pairs)
        self.p_min, self.q_min = settings.cutoffs
        self.sides = (_Side([x[0] for x in self.pairs]), _Side([x[1] for x in self.pairs]))
        self.all_, self.positive = (self._planes([x[k] for x in self.pairs]) for k in (3, 2))
        self.either = settings.orientation == "either"
        everyone = np.arange(self.n, dtype=np.int32)
        self._empty: Places = tuple((everyone, s.start) for s in self.sides)
        self._places: OrderedDict[tuple[int, ...], Places] = OrderedDict()
        self._sets: OrderedDict[tuple[int, ...], tuple[int, int]] = OrderedDict()
        self._held = 0
        self.visited = self.emitted = self.cut_support = self.cut_bound = self.cut_tight = self.work = 0
        self.unfinished: list[tuple] = []

    def _planes(self, counts: list[int]) -> list[tuple[int, int]]:
        """Weights by binary digits: (digit, pairs that have it)."""
        c = np.array(counts, np.int64)
        return [(k, _bits(((c >> k) & 1).nonzero()[0], self.n)) for k in range(int(c.max(initial=0)).bit_length())]

    def _sum(self, bits: int, planes: list[tuple[int, int]]) -> int:
        return sum((bits & mask).bit_count() << k for k, mask in planes)

    def places(self, pat: tuple[int, ...]) -> Places:
        """For either side, the pairs that have a sequence and where its leftmost embedding ends; from those of its longest known prefix."""
        if not pat:
            return self._empty
        got = self._places.get(pat)
        if got is not None:
            self._places.move_to_end(pat)
            return got
        got = tuple(side.step(*at, pat[-1]) for side, at in zip(self.sides, self.places(pat[:-1])))
        self.work += self.n // 300 + 5
        self._places[pat] = got
        self._held += sum(x.nbytes for at in got for x in at)
        while self._held > MEMORY and len(self._places) > 1:
            self._held -= sum(x.nbytes for at in self._places.popitem(last=False)[1] for x in at)
        return got

    def having(self, pat: tuple[int, ...]) -> tuple[int, int]:
        """The pairs that have a sequence on either side."""
        got = self._sets.get(pat)
        if got is None:
            got = self._sets[pat] = tuple(_bits(side.goes_on(*at, pat[-1]), self.n) for side, at in zip(self.sides, self.places(pat[:-1])))
            self.work += self.n // 3000 + 1
            if len(self._sets) * (self.n // 4 + 200) > MEMORY:
                self._sets.popitem(last=False)
        return got

    def _live(self, pl: tuple[int, ...], pr: tuple[int, ...]) -> tuple[int, int]:
        """Pairs that have the pattern in each orientation."""
        a, b = self.having(pl), self.having(pr)
        return a[0] & b[1], a[1] & b[0] if self.either else 0

    def _candidates(self, pl: tuple[int, ...], pr: tuple[int, ...], bits: int) -> list[tuple[int, int, int]]:
        """(side, slot, event) that the loose gaps of a few supporting pairs share."""
        cand: set | None = None
        for _ in range(LOOKED_AT):
            low = bits & -bits
            if not low:
                break
            bits ^= low
            left, right, *_ = self.pairs[low.bit_length() - 1]
            got: set = set()
            for l, r in ((left, right), (right, left))[: 1 + self.either]:
                a, b = _ends(pl, l), _ends(pr, r)
                if a is None or b is None:
                    continue
                for side, pat, ends, seq in ((0, pl, a, l), (1, pr, b, r)):
                    at = len(seq)
                    for j in range(len(pat) - 1, -1, -1):
                        at -= 1
                        while seq[at] != pat[j]:
                            at -= 1
                        got.update((side, j, e) for e in seq[ends[j] : at])
            cand = got if cand is None else cand & got
            if not cand:
                return []
        return sorted(cand or ())

    def _inserted(self, pl: tuple[int, ...], pr: tuple[int, ...], live: tuple[int, int]) -> tuple[bool, bool]:
        """Whether some event can be inserted in all supporting pairs, and whether it can without its side ending later in any."""
        bits, loose = live[0] | live[1], False
        for side, j, e in self._candidates(pl, pr, bits):
            old = (pl, pr)[side]
            new = (*old[:j], e, *old[j:])
            now = self._live(*((new, pr) if side == 0 else (pl, new)))
            if now[0] | now[1] != bits:
                continue
            loose = True
            if not self.s.use_tight_prune:
                break
            if now != live:
                continue
            a, b = self.places(old), self.places(new)
            for o in (0, 1):
                s = side ^ o  # the side of the pairs that holds this side of the pattern
                end = np.full(self.n, -1)
                end[a[s][0]] = a[s][1]
                if live[o] & ~_bits(b[s][0][end[b[s][0]] == b[s][1]], self.n):
                    break
            else:
                return True, True
        return loose, False

    def _frequent(self) -> list[int]:
        """The events that enough pairs have on some side."""
        both: dict[int, int] = {}
        for side in self.sides:
            for e, at in side.at.items():
                both[e] = both.get(e, 0) | _bits(np.searchsorted(side.stop, at, side="right"), self.n)
        return sorted(e for e, who in both.items() if self._sum(who, self.all_) >= self.s.min_sup)

    def mine(self, pl: tuple[int, ...], pr: tuple[int, ...], right_open: bool, budget: float = float("inf")) -> Iterator[tuple]:
        """(pl, pr, p, q, gain) of the pattern and all that grow from it, each once."""
        s = self.s
        events = self._frequent()
        stack: list[tuple] = [(pl, pr, right_open, (events, events))]
        unit = min(10, self.n // 20_000 + 1)
        while stack:
            if self.work > budget:
                for a, b, open_, _ in stack:
                    one, two = self._live(a, b)
                    self._hand_back(a, b, one | two, open_)
                return
            pl, pr, right_open, cand = stack.pop()
            live = self._live(pl, pr)
            bits = live[0] | live[1]
            here = bits.bit_count()
            if here * SHRUNK < self.n:
                yield from self._apart(pl, pr, bits, right_open, budget)
                continue
            self.visited += 1
            self.work += 4 * unit
            loose = False
            if s.closed:
                loose, tight = self._inserted(pl, pr, live)
                self.work += 20
                if tight:
                    self.cut_tight += 1
                    continue
            n, p = self._sum(bits, self.all_), self._sum(bits, self.positive)
            found: list[list[tuple]] = [[], []]
            for side in (0, 1):
                if side == 1 and not right_open and not s.closed:
                    continue
                for e in cand[side]:
                    one, two = self._live((*pl, e), pr) if side == 0 else self._live(pl, (*pr, e))
                    now = one | two
                    self.work += unit
                    c = self._sum(now, self.all_)
                    if c >= s.min_sup:
                        found[side].append((e, c, now))
                    else:
                        self.cut_support += 1
            g = gain_of(p, n - p, s.pos, s.neg)
            if (s.min_disc <= 0 or g >= s.min_disc - 1e-12) and not (s.closed and (loose or any(c == n for x in found for _, c, _ in x))):
                self.emitted += 1
                if s.max_patterns is not None and self.emitted > s.max_patterns:
                    raise TooMany(f"more than {s.max_patterns} patterns in a subtree; raise max_patterns, min_sup or min_disc")
                yield list(pl), list(pr), p, n - p, g
            if s.max_len is not None and len(pl) + len(pr) >= s.max_len:
                continue
            # what can't be appended here can't be appended to a larger pattern
            below = tuple([e for e, *_ in x] for x in found)
            for side in (0, 1):
                if side == 1 and not right_open:
                    continue
                for e, c, now in found[side]:
                    cp = self._sum(now, self.positive)
                    if cp < self.p_min and c - cp < self.q_min:
                        self.cut_bound += 1
                        continue
                    nl, nr = ((*pl, e), pr) if side == 0 else (pl, (*pr, e))
                    if s.scheme == "canonical" and self.either and nl > nr:
                        continue
                    stack.append((nl, nr, right_open and (side == 1 or s.scheme == "basic"), below))

    def _hand_back(self, pl: tuple[int, ...], pr: tuple[int, ...], bits: int, right_open: bool) -> None:
        self.unfinished.append((pl, pr, [(int(i),) for i in members(bits, self.n)], right_open))

    def _apart(self, pl: tuple[int, ...], pr: tuple[int, ...], bits: int, right_open: bool, budget: float) -> Iterator[tuple]:
        """The subtree of a pattern that few of the pairs have, over these only."""
        who = members(bits, self.n)
        pairs = [self.pairs[i] for i in who]
        self.work += len(pairs)
        sub = subtree(pairs, self.s)
        yield from sub.mine(pl, pr, right_open, budget - self.work)
        for c in ("visited", "emitted", "cut_support", "cut_bound", "cut_tight", "work"):
            setattr(self, c, getattr(self, c) + getattr(sub, c))
        # both sort the pairs by size and keep the order of equal ones, so a pair keeps its place among these
        self.unfinished += [(a, b, [(int(who[i]),) for i, *_ in rows], open_) for a, b, rows, open_ in sub.unfinished]
