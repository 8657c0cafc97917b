"""The worked example: every printed value, and the counter-examples of the definitions as they are built."""

import brute
import pytest
from pairmine.functions import score
from pairmine.operators import closure, mine, project, support
from pairmine.operators.local import Settings, Subtree, TooMany
from pairmine.plans import workloads
from pyspark.sql import functions as F


def found(df):
    return {(tuple(r.pl), tuple(r.pr)): (r.p, r.q) for r in df.collect()}


def sup2(x):
    return tuple(brute.codes(x[0])), tuple(brute.codes(x[1]))


@pytest.fixture(scope="module")
def ex(spark):
    return workloads.example(spark).persist()


def test_totals_of_the_example(ex):
    table = brute.example()
    freq = brute.frequent(table, 4)
    assert len(freq) == 241 and len(brute.gains(freq, table, 0.1)) == 52
    assert found(mine.all_frequent(ex, 4)) == freq
    assert found(mine.all_frequent(ex, 4, 0.1)) == brute.gains(freq, table, 0.1)
    closed = brute.closed(freq)
    assert found(mine.closed(ex, 4)) == closed and len(closed) == 14
    best = found(mine.closed(ex, 4, 0.1))
    assert best == brute.gains(closed, table, 0.1)
    assert set(best) == {sup2(x) for x in (("add", "dd"), ("abdd", "ecdde"), ("add", "cd"), ("bdd", "e"), ("dd", "e"))}


def test_printed_scores():
    for p, q, want in ((4, 4, 0.102), (4, 1, 0.229), (5, 2, 0.320), (5, 3, 0.143)):
        assert round(score.gain_of(p, q, 5, 4), 3) == want


def test_levels_and_ablations_agree(ex):
    want = found(mine.closed(ex, 5, 0.1))
    for options in ({"local_rows": 0}, {"use_bound": False}, {"use_tight_prune": False}, {"local_rows": 6}):
        assert found(mine.closed(ex, 5, 0.1, **options)) == want, options
    freq = found(mine.all_frequent(ex, 5))
    assert found(mine.all_frequent(ex, 5, local_rows=0, use_projection=False)) == freq
    for scheme in ("basic", "ordered"):
        both = found(mine.all_frequent(ex, 5, scheme=scheme))
        assert {k: v for k, v in both.items() if k[0] <= k[1]} == freq
        assert all((k[1], k[0]) in both for k in both)


def test_baseline(ex):
    want = found(mine.all_frequent(ex, 4))
    assert found(mine.baseline(ex, 4)) == want == found(mine.baseline(ex, 4, strategy="cross"))
    with pytest.raises(TooMany):
        mine.baseline(ex, 4, strategy="cross", max_candidates=3)


def test_guards_fail_loudly(ex):
    with pytest.raises(Exception, match="more than 10 patterns"):
        mine.all_frequent(ex, 4, max_patterns=10).collect()
    assert all(len(a) + len(b) <= 3 for a, b in found(mine.all_frequent(ex, 4, max_len=3)))


def test_share_as_threshold(ex):
    assert found(mine.all_frequent(ex, 0.44)) == found(mine.all_frequent(ex, 4))


def test_gap_sets():
    pair = (brute.codes("abbbcbcd"), brute.codes("acbbcdx"))
    loose = closure.pair_gaps([2, 3], [24], *pair, tight=False)
    tight = closure.pair_gaps([2, 3], [24], *pair, tight=True)
    assert loose == [{1, 2, 3}, {2, 3}, {1, 2, 3, 4}]
    assert tight == [{1, 2}, {2}, {1, 2, 3, 4}]
    assert closure.pair_gaps([9], [1], *pair, tight=False) is None


@pytest.mark.parametrize(
    "table",
    [
        [([5, 1], [26]), ([1, 5, 1], [26])],
        [([1, 2, 2], [26])],
        [([1, 24], [2, 25]), ([1, 26], [2, 24])],
        [([1], []), ([1, 2], [1, 2]), ([1, 2], [1, 2])],
        [([1, 1], [1, 1]), ([1, 1], [1, 1])],
    ],
)
def test_counter_examples(spark, table):
    rows = [(i, l, r, i % 2) for i, (l, r) in enumerate(table)]
    df = spark.createDataFrame(rows, "pair_id long, left array<int>, right array<int>, label int")
    for ms in (1, 2):
        freq = brute.frequent(rows, ms)
        assert found(mine.all_frequent(df, ms)) == freq
        assert found(mine.closed(df, ms)) == brute.closed(freq)


def test_projection_keeps_consumed_pairs(spark, ex):
    pats = spark.createDataFrame([([1], [5, 3, 4, 4, 5]), ([1, 4], [3, 4])], "pl array<int>, pr array<int>")
    rows = project.project(ex, pats)
    n = {tuple(r.pl): r.sup for r in project.support(rows).collect()}
    assert n[(1,)] == 5
    one = project.suffixes(rows.where("pair_id = 1")).where("size(pl) = 2").first()
    assert (one.first_left, one.first_right, one.second_left, one.first_idx_l, one.first_idx_r) == ([4], [4, 5], None, 4, 4)


def test_support_of_given(spark, ex):
    pats = spark.createDataFrame([([1], [4]), ([6], [6])], "pl array<int>, pr array<int>")
    assert {tuple(r.pl): (r.p, r.q, r.sup) for r in support.count(ex, pats).collect()} == {(1,): (4, 4, 8), (6,): (0, 0, 0)}


def test_bound_and_cutoffs():
    for pos, neg in ((5, 4), (20, 13), (3, 0), (0, 4), (7, 70)):
        for d in (0.01, 0.1, 0.3, 0.9):
            a, b = score.bound_cutoffs(pos, neg, d)
            for p in range(pos + 1):
                for q in range(neg + 1):
                    bound = max(score.gain_of(p, 0, pos, neg), score.gain_of(0, q, pos, neg))
                    assert score.gain_of(p, q, pos, neg) <= bound + 1e-12
                    assert (p >= a or q >= b) == (bound >= d)


def run_local(table, min_sup, min_disc, closed, orientation="either", **more):
    pos = sum(r[3] for r in table)
    s = Settings(min_sup, min_disc, pos, len(table) - pos, closed, orientation, "canonical" if orientation == "either" else "ordered", **more)
    tree, out = Subtree([r[1:] for r in table], s), {}
    events = {e for r in table for e in r[1] + r[2]}
    for a in events:
        for b in events:
            rows = tree.entries((a,), (b,)) if orientation == "direct" or a <= b else []
            if len(rows) >= min_sup:
                for pl, pr, p, q, _ in tree.grow((a,), (b,), rows, True):
                    assert (tuple(pl), tuple(pr)) not in out
                    out[tuple(pl), tuple(pr)] = (p, q)
    return out, tree.visited


def test_random_tables_against_brute_force():
    import random

    rnd = random.Random(7)
    for k in range(200):
        seq = lambda: [rnd.randint(1, 3 + k % 2) for _ in range(rnd.randint(0, 5))]
        table = [(i, seq(), seq(), rnd.randint(0, 1)) for i in range(rnd.randint(2, 6))]
        for o in ("either", "direct"):
            freq = brute.frequent(table, 2, o)
            closed = brute.closed(freq, o)
            got, visited = run_local(table, 2, 0, False, o)
            assert got == freq and visited == len(freq)
            assert run_local(table, 2, 0, True, o)[0] == closed
            assert run_local(table, 2, 0.2, True, o)[0] == brute.gains(closed, table, 0.2)
            assert run_local(table, 2, 0.2, True, o, use_tight_prune=False)[0] == brute.gains(closed, table, 0.2)


def test_invariants(spark, ex):
    want = found(mine.all_frequent(ex, 4))
    swapped = ex.selectExpr("pair_id", "if(pair_id % 2 = 0, `right`, `left`) as left", "if(pair_id % 2 = 0, `left`, `right`) as right", "label")
    assert found(mine.all_frequent(swapped, 4)) == want
    doubled = ex.unionAll(ex.selectExpr("pair_id + 100", "`left`", "`right`", "label"))
    assert found(mine.all_frequent(doubled, 8)) == {k: (2 * p, 2 * q) for k, (p, q) in want.items()}
    flipped = {(tuple(r.pl), tuple(r.pr)): round(r.gain, 9) for r in mine.all_frequent(ex.selectExpr("pair_id", "`left`", "`right`", "1 - label as label"), 4).collect()}
    assert flipped == {(tuple(r.pl), tuple(r.pr)): round(r.gain, 9) for r in mine.all_frequent(ex, 4).collect()}
    one = ex.selectExpr("pair_id", "`left`", "`right`", "1 as label")
    assert all(r.gain == 0 for r in mine.all_frequent(one, 4).collect())
    assert mine.closed(ex.limit(0), 1).count() == 0


def test_equal_pairs_are_mined_once(spark, ex):
    """A table of copies has the patterns of one at as many times the support, in as many visits of supporting rows."""
    many = ex.crossJoin(spark.range(7).select(F.col("id").alias("k"))).selectExpr("pair_id * 7 + k as pair_id", "`left`", "`right`", "label")
    work = []
    for pairs, ms in ((ex, 4), (many, 28)):
        for f in (mine.all_frequent, mine.closed):
            rows: list[dict] = []
            got = found(f(pairs, ms, 0.1, counters=rows))
            work.append((got, sum(r["work"] for r in rows if "work" in r)))
    for (one, a), (more, b) in zip(work[:2], work[2:]):
        assert more == {k: (7 * p, 7 * q) for k, (p, q) in one.items()} and a == b
    assert found(mine.closed(many, 28, 0.1, local_rows=0)) == work[3][0]
