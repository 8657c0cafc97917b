"""Plain-Python answers for small tables."""

from __future__ import annotations

import itertools

from pairmine.functions.score import gain_of

EXAMPLE = [
    ("abdd", "ecdde", 1), ("abdd", "ecdde", 1), ("abdd", "ecdde", 1), ("aabdd", "ecdde", 1), ("bcdd", "efg", 1),
    ("abdd", "ecdde", 0), ("abdd", "edcde", 0), ("abdd", "cdd", 0), ("add", "ecded", 0),
]


def codes(text: str) -> list[int]:
    return [ord(c) - 96 for c in text]


def example() -> list[tuple]:
    return [(i + 1, codes(l), codes(r), y) for i, (l, r, y) in enumerate(EXAMPLE)]


def subs(seq) -> set:
    return {tuple(seq[i] for i in c) for n in range(1, len(seq) + 1) for c in itertools.combinations(range(len(seq)), n)}


def is_sub(a, b) -> bool:
    it = iter(b)
    return all(x in it for x in a)


def frequent(table, min_sup: int, orientation: str = "either", canonical: bool = True) -> dict:
    """{(pl, pr): (p, q)}"""
    found: dict = {}
    for i, left, right, y in table:
        l, r = subs(left), subs(right)
        mine = {(a, b) for a in l for b in r}
        if orientation == "either":
            mine |= {(b, a) for a, b in mine}
            if canonical:
                mine = {x for x in mine if x[0] <= x[1]}
        for x in mine:
            p, q = found.get(x, (0, 0))
            found[x] = (p + y, q + 1 - y)
    return {k: v for k, v in found.items() if sum(v) >= min_sup}


def covers(big, small, orientation: str = "either") -> bool:
    if len(big[0]) + len(big[1]) <= len(small[0]) + len(small[1]):
        return False
    direct = is_sub(small[0], big[0]) and is_sub(small[1], big[1])
    return direct or (orientation == "either" and is_sub(small[0], big[1]) and is_sub(small[1], big[0]))


def closed(freq: dict, orientation: str = "either") -> dict:
    by: dict = {}
    for k, v in freq.items():
        by.setdefault(v, []).append(k)
    return {k: v for k, v in freq.items() if not any(covers(o, k, orientation) for o in by[v])}


def gains(freq: dict, table, min_disc: float) -> dict:
    pos = sum(r[3] for r in table)
    neg = len(table) - pos
    return {k: v for k, v in freq.items() if min_disc <= 0 or gain_of(*v, pos, neg) >= min_disc - 1e-12}
