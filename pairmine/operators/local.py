"""A depth-first miner of one projected subtree, for a task that holds all of the subtree's supporting pairs."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from itertools import chain

from ..functions.score import bound_cutoffs, gain_of

#: Left, right, how many positive pairs it stands for and how many in all; 0 or 1, and 1, if it is one pair.
Pair = tuple[list[int], list[int], int, int]
#: A supporting pair: its number, then for pl and pr the ends of their leftmost embedding, first in (left, right), then in (right, left); None where dead.
Entry = tuple[int, tuple[int, ...] | None, tuple[int, ...] | None, tuple[int, ...] | None, tuple[int, ...] | None]
#: A pattern that is still to be visited: pl, pr, its supporting pairs, whether its right side may grow.
Node = tuple[tuple[int, ...], tuple[int, ...], list[Entry], bool]


@dataclass(frozen=True)
class Settings:
    """What a run asks for, and the switches of its ablations."""

    min_sup: int
    min_disc: float
    pos: int
    neg: int
    closed: bool = False
    orientation: str = "either"
    scheme: str = "canonical"
    use_bound: bool = True
    use_tight_prune: bool = True
    max_len: int | None = None
    max_patterns: int | None = None

    @property
    def cutoffs(self) -> tuple[int, int]:
        return bound_cutoffs(self.pos, self.neg, self.min_disc - 1e-12 if self.min_disc > 0 and self.use_bound else 0)


class TooMany(RuntimeError):
    """A guard on the number of patterns was passed; nothing is cut off silently."""


class Subtree:
    """work counts the supporting pairs of all patterns visited; grow() stops where it passes budget and leaves the rest in unfinished."""

    def __init__(self, pairs: Sequence[Pair], settings: Settings) -> None:
        # short pairs first: they let fewer events into a gap, so a gap that isn't shared shows early
        self.pairs, self.s = sorted(((*x, 1) if len(x) == 3 else x for x in pairs), key=lambda x: len(x[0]) + len(x[1])), settings
        self.p_min, self.q_min = settings.cutoffs
        self._reversed: list[tuple[list[int], list[int]] | None] = [None] * len(self.pairs)
        self._sets: list[tuple[dict, dict]] = [({}, {}) for _ in self.pairs]
        self.visited = self.emitted = self.cut_support = self.cut_bound = self.cut_tight = self.work = 0
        self.unfinished: list[Node] = []

    def _behind(self, i: int, side: int, at: int) -> frozenset:
        """The events behind a place of a pair's side."""
        known = self._sets[i][side]
        if at not in known:
            known[at] = frozenset(self.pairs[i][side][at:])
        return known[at]

    def entries(self, pl: Sequence[int], pr: Sequence[int]) -> list[Entry]:
        """The projection on a pattern, from scratch."""
        out = []
        for i, (left, right, *_) in enumerate(self.pairs):
            a = _ends(pl, left)
            b = _ends(pr, right) if a else None
            c = _ends(pl, right) if self.s.orientation == "either" else None
            d = _ends(pr, left) if c else None
            if b or d:
                out.append((i, a if b else None, b, c if d else None, d))
        return out

    def _counts(self, rows: list[Entry]) -> tuple[tuple[Counter, Counter], tuple[Counter, Counter]]:
        """For each side, the supports of its appends and the positive ones."""
        all_: tuple[dict, dict] = ({}, {})  # by the number of pairs that a row stands for
        pos: tuple[dict, dict] = ({}, {})
        behind = self._behind
        for i, a, b, c, d in rows:
            if a is None:
                l, r = behind(i, 1, c[-1]), behind(i, 0, d[-1])
            elif c is None:
                l, r = behind(i, 0, a[-1]), behind(i, 1, b[-1])
            else:
                l, r = behind(i, 0, a[-1]) | behind(i, 1, c[-1]), behind(i, 1, b[-1]) | behind(i, 0, d[-1])
            _, _, y, w = self.pairs[i]
            all_[0].setdefault(w, []).append(l)
            all_[1].setdefault(w, []).append(r)
            if y:
                pos[0].setdefault(y, []).append(l)
                pos[1].setdefault(y, []).append(r)

        def count(x: dict) -> Counter:
            out: Counter = Counter()
            for w, sets in x.items():
                one = Counter(chain.from_iterable(sets))
                if w == 1 and not out:
                    out = one
                else:
                    for e, n in one.items():
                        out[e] += n * w
            return out

        return (count(all_[0]), count(pos[0])), (count(all_[1]), count(pos[1]))

    def _append(self, rows: list[Entry], side: int, e: int) -> list[Entry]:
        out = []
        for i, a, b, c, d in rows:
            sets, pair = self._sets[i], self.pairs[i]  # _counts() has asked for the sets of these places
            if side == 0:
                a = (*a, pair[0].index(e, a[-1]) + 1) if a and e in sets[0][a[-1]] else None
                c = (*c, pair[1].index(e, c[-1]) + 1) if c and e in sets[1][c[-1]] else None
                if a is None:
                    b = None
                if c is None:
                    d = None
            else:
                b = (*b, pair[1].index(e, b[-1]) + 1) if b and e in sets[1][b[-1]] else None
                d = (*d, pair[0].index(e, d[-1]) + 1) if d and e in sets[0][d[-1]] else None
                if b is None:
                    a = None
                if d is None:
                    c = None
            if a is not None or c is not None:
                out.append((i, a, b, c, d))
        return out

    def _shared(self, pl: tuple[int, ...], pr: tuple[int, ...], rows: list[Entry], tight: bool, cand: list[dict] | None = None) -> list[dict] | None:
        """For each side {slot: events} that every row lets into the slot, of cand only if given; None if there is none. Slots that are out are not looked at again."""
        for i, a, b, c, d in rows:
            if self._reversed[i] is None:
                self._reversed[i] = (self.pairs[i][0][::-1], self.pairs[i][1][::-1])
            live = [x for x in ((a, b, 0), (c, d, 1)) if x[0] is not None]
            new: list[dict] = [{}, {}]
            for s, pat in ((0, pl), (1, pr)):
                here = None if cand is None else cand[s]
                if here is not None and not here:
                    continue
                low = 0 if here is None else min(here)
                found = []
                for x in live:
                    ends = x[s]
                    seq, back = self.pairs[i][s ^ x[2]], self._reversed[i][s ^ x[2]]
                    at = len(seq) - ends[-1] if tight else 0
                    got = {}
                    for j in range(len(pat) - 1, low - 1, -1):
                        at = back.index(pat[j], at) + 1
                        if here is None or j in here:
                            got[j] = seq[ends[j] : len(seq) - at]
                    found.append(got)
                first, second = found[0], found[-1]
                for j in range(len(pat)) if here is None else here:
                    u, v = first[j], second[j]
                    if here is None:
                        ok = set(u) & set(v) if tight else {*u, *v}
                    elif tight:
                        ok = [e for e in here[j] if e in u and e in v]
                    else:
                        ok = [e for e in here[j] if e in u or e in v]
                    if ok:
                        new[s][j] = list(ok)
            if not new[0] and not new[1]:
                return None
            cand = new
        return cand

    def _skips(self, rows: list[Entry]) -> bool:
        """Whether the tight gap before the last event of a side shares an event in all rows: the usual reason to cut, seen without the rightmost embeddings."""
        for s in (0, 1):
            cand: list[int] | None = None
            for i, a, b, c, d in rows:
                for ends, flip in (((a, b)[s], 0), ((c, d)[s], 1)):
                    if ends is not None:
                        seg = self.pairs[i][s ^ flip][ends[-2] : ends[-1] - 1]
                        cand = seg if cand is None else [e for e in cand if e in seg]
                        if not cand:
                            break
                if not cand:
                    break
            if cand:
                return True
        return False

    def mine(self, pl: tuple[int, ...], pr: tuple[int, ...], right_open: bool, budget: float = float("inf")) -> Iterator[tuple]:
        """grow() from the pattern's own projection."""
        return self.grow(pl, pr, self.entries(pl, pr), right_open, budget)

    def grow(self, pl: tuple[int, ...], pr: tuple[int, ...], rows: list[Entry], right_open: bool, budget: float = float("inf")) -> Iterator[tuple]:
        """(pl, pr, p, q, gain) of the pattern and all that grow from it, each once."""
        s = self.s
        stack: list[Node] = [(pl, pr, rows, right_open)]
        while stack:
            if self.work > budget:
                self.unfinished += stack
                return
            pl, pr, rows, right_open = stack.pop()
            self.visited += 1
            self.work += len(rows)
            if s.closed and s.use_tight_prune and self._skips(rows):
                self.cut_tight += 1
                continue
            # what every pair lets in tightly it lets in loosely, so tight gaps are asked only for what loose ones share
            loose = self._shared(pl, pr, rows, False) if s.closed else None
            if loose and s.use_tight_prune and self._shared(pl, pr, rows, True, loose):
                self.cut_tight += 1
                continue
            n = sum(self.pairs[x[0]][3] for x in rows)
            p = sum(self.pairs[x[0]][2] for x in rows)
            counts = self._counts(rows)
            g = gain_of(p, n - p, s.pos, s.neg)
            if (s.min_disc <= 0 or g >= s.min_disc - 1e-12) and not (s.closed and (loose or any(n in c.values() for c, _ in counts))):
                self.emitted += 1
                if s.max_patterns is not None and self.emitted > s.max_patterns:
                    raise TooMany(f"more than {s.max_patterns} patterns in a subtree; raise max_patterns, min_sup or min_disc")
                yield list(pl), list(pr), p, n - p, g
            if s.max_len is not None and len(pl) + len(pr) >= s.max_len:
                continue
            for side, (every, positive) in enumerate(counts):
                if side == 1 and not right_open:
                    continue
                for e, c in every.items():
                    if c < s.min_sup:
                        self.cut_support += 1
                        continue
                    cp = positive.get(e, 0)
                    if cp < self.p_min and c - cp < self.q_min:
                        self.cut_bound += 1
                        continue
                    nl, nr = ((*pl, e), pr) if side == 0 else (pl, (*pr, e))
                    if s.scheme == "canonical" and s.orientation == "either" and nl > nr:
                        continue
                    stack.append((nl, nr, self._append(rows, side, e), right_open and (side == 1 or s.scheme == "basic")))


def _ends(pat: Sequence[int], seq: list[int]) -> tuple[int, ...] | None:
    """Ends of the prefixes of pat in its leftmost embedding, from 0; None if it doesn't occur."""
    out, at = [0], 0
    for e in pat:
        try:
            at = seq.index(e, at) + 1
        except ValueError:
            return None
        out.append(at)
    return tuple(out)
