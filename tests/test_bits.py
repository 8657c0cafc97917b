"""The miner over bit sets against brute force, and what it spares."""

import random
from collections import Counter

import brute
import pytest
from pairmine.operators import bits, mine
from pairmine.operators.local import Settings, Subtree


def run_bits(table, min_sup, min_disc, closed, orientation="either", budget=float("inf"), **more):
    """All patterns, equal pairs as one row; what a tree hands back goes to another one."""
    pos = sum(r[3] for r in table)
    s = Settings(min_sup, min_disc, pos, len(table) - pos, closed, orientation, "canonical" if orientation == "either" else "ordered", **more)
    all_, positive = Counter(), Counter()
    for _, l, r, y in table:
        all_[tuple(l), tuple(r)] += 1
        positive[tuple(l), tuple(r)] += y
    pairs, out = [(list(l), list(r), positive[l, r], w) for (l, r), w in all_.items()], {}
    events = {e for r in table for e in r[1] + r[2]}
    for a in events:
        for b in events:
            few = Subtree(pairs, s).entries((a,), (b,)) if orientation == "direct" or a <= b else []
            held = sorted(pairs, key=lambda x: len(x[0]) + len(x[1]))
            left = [((a,), (b,), [held[i] for i, *_ in few], True)]
            while left:
                pl, pr, own, open_ = left.pop()
                if sum(x[3] for x in own) < min_sup:
                    continue
                tree = bits.BitSubtree(own, s)
                for x, y, p, q, _ in tree.mine(pl, pr, open_, budget):
                    assert (tuple(x), tuple(y)) not in out
                    out[tuple(x), tuple(y)] = (p, q)
                left += [(x, y, [tree.pairs[i] for i, *_ in rows], o) for x, y, rows, o in tree.unfinished]
    return out


@pytest.mark.parametrize("few", [0, 64])
def test_random_tables_against_brute_force(monkeypatch, few):
    monkeypatch.setattr(bits, "FEW", few)
    monkeypatch.setattr(bits, "SHRUNK", 2 if few else 1.3)
    monkeypatch.setattr(bits, "LOOKED_AT", 1)
    rnd = random.Random(9)
    for k in range(60):
        seq = lambda: [rnd.randint(1, 2 + k % 3) for _ in range(rnd.randint(0, 5))]
        table = [(i, seq(), seq(), rnd.randint(0, 1)) for i in range(rnd.randint(2, 9))]
        table += rnd.sample(table, 1) * (k % 4)
        for o in ("either", "direct"):
            freq = brute.frequent(table, 2, o)
            closed = brute.closed(freq, o)
            assert run_bits(table, 2, 0, False, o) == freq
            assert run_bits(table, 2, 0, True, o) == closed
            assert run_bits(table, 2, 0, True, o, budget=60) == closed
            assert run_bits(table, 2, 0.2, True, o) == brute.gains(closed, table, 0.2)
            assert run_bits(table, 2, 0.2, True, o, use_tight_prune=False) == brute.gains(closed, table, 0.2)


def test_forgotten_sequences_are_made_again(monkeypatch):
    monkeypatch.setattr(bits, "MEMORY", 1)
    table = brute.example()
    assert run_bits(table, 4, 0, True) == brute.closed(brute.frequent(table, 4))


def test_dense_patterns_take_no_visit_of_each_pair(spark):
    """Patterns that many pairs have: far fewer units of work than supporting pairs."""
    rnd = random.Random(3)
    rows = [(i, [rnd.randint(1, 3) for _ in range(6)], [rnd.randint(1, 3) for _ in range(6)], i % 2) for i in range(300)]
    pairs = spark.createDataFrame(rows, "pair_id long, left array<int>, right array<int>, label int").persist()
    freq = brute.frequent(rows, 100, "direct")
    for run, want in ((mine.all_frequent, freq), (mine.closed, brute.closed(freq, "direct"))):
        counters: list[dict] = []
        assert {(tuple(r.pl), tuple(r.pr)): (r.p, r.q) for r in run(pairs, 100, counters=counters, orientation="direct").collect()} == want
        assert sum(r["work"] for r in counters if "work" in r) < sum(p + q for p, q in freq.values()) / 3
    pairs.unpersist()


def test_low_supports_are_mined_pair_by_pair():
    """Where a few pairs are enough, trying every event on sets of all pairs costs more than visiting the pairs."""
    rnd = random.Random(8)
    pairs = [([1] + [rnd.randint(2, 40) for _ in range(5)], [1] + [rnd.randint(2, 40) for _ in range(5)], i % 2, 1) for i in range(100)]
    found = []
    for least in (2, 16):
        s = Settings(least, 0, 50, 50, True, "either", "canonical")
        tree, other = bits.subtree(pairs, s), bits.BitSubtree(pairs, s)
        assert type(tree) is (Subtree if least == 2 else bits.BitSubtree)
        found.append(sorted(tree.mine((1,), (1,), True)))
        assert found[-1] == sorted(other.mine((1,), (1,), True))
    assert len(found[0]) > len(found[1]) > 0


def test_few_events_are_mined_over_bit_sets_at_low_shares():
    """Over few events a pattern costs little there, also where its share of the pairs is small."""
    rnd = random.Random(12)
    pairs = [([1] + [rnd.randint(1, 4) for _ in range(3)], [1] + [rnd.randint(1, 4) for _ in range(3)], i % 2, 1) for i in range(1800)]
    s = Settings(17, 0.0001, 900, 900, True, "either", "canonical")
    tree = bits.subtree(pairs, s)
    assert type(tree) is bits.BitSubtree
    found = sorted(tree.mine((1,), (1,), True))
    assert found == sorted(Subtree(pairs, s).mine((1,), (1,), True)) and len(found) > 100
