"""Class entropy, information gain, its bound over all larger patterns, and the integer cut-offs that equal the bound.

Logarithms are to base 2 and 0 log 0 is 0. P and N are the table's class totals, p and q a pattern's supports in them.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _c(x: Column | float) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


def _plogp(part: Column, whole: Column) -> Column:
    share = part / whole
    return F.when((part <= 0) | (whole <= 0), 0.0).otherwise(share * F.log2(share))


def entropy(pos: Column | float, neg: Column | float) -> Column:
    pos, neg = _c(pos), _c(neg)
    n = pos + neg
    return -(_plogp(pos, n) + _plogp(neg, n))


def gain(p: Column | float, q: Column | float, pos: Column | float, neg: Column | float) -> Column:
    """Information gain of a pattern's presence about the class; 0 for an empty table."""
    p, q, pos, neg = map(_c, (p, q, pos, neg))
    n = pos + neg
    rest = (p + q) / n * entropy(p, q) + (n - p - q) / n * entropy(pos - p, neg - q)
    return F.when(n > 0, entropy(pos, neg) - rest).otherwise(0.0)


def gain_agg(hit: Column, label: Column) -> Column:
    """gain() as an aggregate over rows, one for each pair: hit is whether the pair has the pattern, label its class (1 or 0)."""
    p, q = F.sum(F.when(hit & (label == 1), 1).otherwise(0)), F.sum(F.when(hit & (label == 0), 1).otherwise(0))
    return gain(p, q, F.sum(F.when(label == 1, 1).otherwise(0)), F.sum(F.when(label == 0, 1).otherwise(0)))


def gain_bound(p: Column | float, q: Column | float, pos: Column | float, neg: Column | float) -> Column:
    """No pattern that contains this one has a larger gain."""
    zero = F.lit(0)
    return F.greatest(gain(p, zero, pos, neg), gain(zero, q, pos, neg))


def gain_slope(p: Column | float, q: Column | float, pos: Column | float, neg: Column | float) -> Column:
    """struct(dp, dq): signs of the gain's partial derivatives, those of p/P - q/N and its negative."""
    p, q, pos, neg = map(_c, (p, q, pos, neg))
    d = p / pos - q / neg
    return F.struct(F.signum(d).cast("int").alias("dp"), F.signum(-d).cast("int").alias("dq"))


def gain_of(p: float, q: float, pos: float, neg: float) -> float:
    """gain() of plain numbers."""

    def h(a: float, b: float) -> float:
        n = a + b
        return -sum(x / n * math.log2(x / n) for x in (a, b) if x > 0) if n > 0 else 0.0

    n = pos + neg
    return h(pos, neg) - (p + q) / n * h(p, q) - (n - p - q) / n * h(pos - p, neg - q) if n else 0.0


def bound_cutoffs(pos: int, neg: int, min_disc: float) -> tuple[int, int]:
    """(p_min, q_min): the gain bound reaches min_disc iff p >= p_min or q >= q_min. A class total + 1 is never reached.

    Each half of the bound rises with its support, so both cut-offs are found by bisection.
    """
    if min_disc <= 0:
        return 0, 0

    def least(top: int, value) -> int:
        lo, hi = 0, top + 1
        while lo < hi:
            mid = (lo + hi) // 2
            if mid > top or value(mid) >= min_disc:
                hi = mid
            else:
                lo = mid + 1
        return lo

    return least(pos, lambda p: gain_of(p, 0, pos, neg)), least(neg, lambda q: gain_of(0, q, pos, neg))


def totals(pairs: DataFrame) -> tuple[int, int]:
    """(P, N) of a pair table: one row comes to the driver."""
    r = pairs.agg(F.coalesce(F.sum("label"), F.lit(0)).alias("p"), F.count("*").alias("n")).first()
    return int(r["p"]), int(r["n"] - r["p"])
