"""The miner of all patterns over few events, against the one that visits pairs."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pairmine.operators import grid, mine
from pairmine.operators.local import Settings, Subtree
from pairmine.sources.pairs import orders_pairs

PAIRS = pa.schema([("left", pa.list_(pa.int32())), ("right", pa.list_(pa.int32())), ("label", pa.int32()), ("w", pa.int32())])


def run_grid(rows, s, pl, pr, budget=float("inf")):
    """All patterns of a subtree; what a grid hands back goes to another one."""
    t = pa.table(list(zip(*rows)), schema=PAIRS)
    left, out = [(pl, pr, np.arange(len(rows)), True)], []
    while left:
        a, b, who, open_ = left.pop()
        tree = grid.grid(t.take(pa.array(who)), s, a, b)
        for x in tree.mine(a, b, open_, budget):
            out += [(r["pl"], r["pr"], r["p"], r["q"], round(r["gain"], 9)) for r in x.to_pylist()]
        left += [(x, y, who[here], o) for x, y, here, o in tree.unfinished]
    return sorted(out)


@pytest.mark.parametrize("shrunk, words, memory, strip", [(4, 32, 64_000_000, 4_000_000), (1, 1, 64_000_000, 500), (2, 1, 200, 4_000_000)])
def test_random_subtrees(monkeypatch, shrunk, words, memory, strip):
    """With pairs of several weights, over all pairs and over parts of them, rights in one block and in many, in one go and handed back."""
    for name, value in {"FEW": -1, "AGAIN": 0, "SHRUNK": shrunk, "WORDS": words, "MEMORY": memory, "STRIP": strip}.items():
        monkeypatch.setattr(grid, name, value)
    rnd, some = random.Random(4), 0
    for k in range(60):
        seq = lambda: [rnd.randint(1, 2 + k % 3) for _ in range(rnd.randint(0, 6))]
        pairs = [(seq(), seq(), rnd.randint(0, w), w) for w in rnd.choices([1, 1, 2, 5], k=rnd.randint(5, 50))]
        n, pos = sum(x[3] for x in pairs), sum(x[2] for x in pairs)
        for o, scheme in (("either", "canonical"), ("direct", "ordered")):
            s = Settings(max(2, n // 10), (0, 0.01)[k % 2], pos, n - pos, False, o, scheme, max_len=(None, 5)[k % 5 == 0])
            tree = Subtree(pairs, s)
            rows = tree.entries((1,), (2,))
            own = [tree.pairs[x[0]] for x in rows]
            if sum(x[3] for x in own) < s.min_sup:
                continue
            want = sorted((*x[:4], round(x[4], 9)) for x in tree.grow((1,), (2,), rows, True))
            assert run_grid(own, s, (1,), (2,)) == want
            assert run_grid(own, s, (1,), (2,), budget=200) == want
            some += len(want)
    assert some > 1000


def test_all_patterns_of_few_events_are_counted_as_a_grid(monkeypatch):
    """However low the least support is: the miners of single patterns aren't asked."""
    monkeypatch.setattr(mine, "subtree", None)
    monkeypatch.setattr(grid, "AGAIN", 0)
    rnd = random.Random(6)
    pairs = [([1] + [rnd.randint(1, 5) for _ in range(5)], [1] + [rnd.randint(1, 5) for _ in range(5)], i % 2, 1) for i in range(400)]
    s = Settings(3, 0, 200, 200, False, "either", "canonical")
    n = len(pairs)
    table = {"pid": [7] * n, "pl": [[1]] * n, "pr": [[1]] * n, "phase": ["R"] * n} | dict(zip(PAIRS.names, zip(*pairs)))
    schema = pa.schema([("pid", pa.int64()), ("pl", pa.list_(pa.int32())), ("pr", pa.list_(pa.int32())), ("phase", pa.string()), *PAIRS])
    want = sorted(x[:4] for x in Subtree(pairs, s).mine((1,), (1,), True))
    for budget in (float("inf"), 1000):
        got, handed, todo = [], 0, [pa.table(table, schema=schema)]
        while todo:
            out = pa.Table.from_batches(mine._subtrees(iter(todo.pop().to_batches()), s, budget)).to_pylist()
            got += [(r["pl"], r["pr"], r["p"], r["q"]) for r in out if r["kind"] == 0]
            back: dict = {}
            for r in out:
                if r["kind"] == 1:
                    back.setdefault((*r["pl"], 0, *r["pr"]), []).append({c: r.get(c) for c in schema.names} | {"pid": 1})
            handed += len(back)
            for rows in back.values():
                if len(rows) > grid.FEW or rows[0]["pl"] > rows[0]["pr"]:
                    todo.append(pa.Table.from_pylist(rows, schema=schema))
                else:
                    tree = Subtree([(r["left"], r["right"], r["label"], r["w"]) for r in rows], s)
                    got += [tuple(x[:4]) for x in tree.mine(tuple(rows[0]["pl"]), tuple(rows[0]["pr"]), rows[0]["phase"] == "R")]
        assert sorted(got) == want
        assert bool(handed) == (budget == 1000)


def test_few_base_patterns_go_to_tasks_whole(monkeypatch, spark):
    """Orders have so few events that no level is mined over the whole cluster, whatever pairs a pattern has."""
    monkeypatch.setattr(mine, "LOCAL_ROWS", 5)
    monkeypatch.setattr(mine, "DENSE_ROWS", 5)
    seen: list[dict] = []
    got = mine.all_frequent(orders_pairs(spark, "/root/testdata/sf0.001"), 40, counters=seen)
    levels = [r for r in seen if "events" in r]
    assert [r["local"] == r["patterns"] > 0 for r in levels] == [True]
    assert got.count() > levels[0]["patterns"]
