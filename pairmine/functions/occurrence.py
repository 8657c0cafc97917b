"""Where a pattern occurs in a sequence and in a pair, as column expressions over integer arrays.

Positions count consumed events: 0 is before the first one, size(seq) after the last. NULL means no occurrence; "consumed
to the end" is a position like any other.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

INTS = "array<int>"


def _matched(pat: Column, seq: Column) -> Column:
    """Number of events of pat matched by the leftmost embedding in seq."""
    return F.aggregate(seq, F.lit(0), lambda j, x: j + F.when(F.get(pat, j) == x, 1).otherwise(0))


def is_subseq(pat: Column, seq: Column) -> Column:
    """Whether pat is a subsequence of seq, at strictly rising positions. The empty sequence always is."""
    return _matched(pat, seq) == F.size(pat)


def leftmost(pat: Column, seq: Column) -> Column:
    """Ends of the prefixes of pat in the leftmost embedding, as an array as long as what matches of pat."""
    start = F.struct(F.lit(0).alias("i"), F.array().cast(INTS).alias("at"))

    def step(acc: Column, x: Column) -> Column:
        i = acc["i"] + 1
        hit = F.get(pat, F.size(acc["at"])) == x
        return F.struct(i.alias("i"), F.when(hit, F.array_append(acc["at"], i)).otherwise(acc["at"]).alias("at"))

    return F.aggregate(seq, start, step, lambda acc: acc["at"])


def first_end(pat: Column, seq: Column) -> Column:
    """Position after the shortest prefix of seq that has pat; NULL if there is none."""
    start = F.struct(F.lit(0).alias("i"), F.lit(0).alias("j"), F.lit(0).alias("end"))

    def step(acc: Column, x: Column) -> Column:
        hit = F.coalesce(F.get(pat, acc["j"]) == x, F.lit(False))
        i = acc["i"] + 1
        return F.struct(i.alias("i"), F.when(hit, acc["j"] + 1).otherwise(acc["j"]).alias("j"), F.when(hit, i).otherwise(acc["end"]).alias("end"))

    return F.aggregate(seq, start, step, lambda acc: F.when(acc["j"] == F.size(pat), acc["end"]))


def rightmost(pat: Column, seq: Column, upto: Column | None = None) -> Column:
    """0-based places of the events of pat in the rightmost embedding in the first `upto` events of seq; shorter than pat if there is none."""
    n = F.size(seq) if upto is None else upto
    back, want = F.reverse(F.slice(seq, 1, F.greatest(n, F.lit(0)))), F.reverse(pat)
    return F.reverse(F.transform(leftmost(want, back), lambda e: n - e))


def next_pos(seq: Column, pos: Column, event: Column) -> Column:
    """Position after the next `event` behind pos; NULL if there is none or pos is NULL."""
    at = F.array_position(F.slice(seq, pos + 1, F.greatest(F.size(seq) - pos, F.lit(0))), event)
    return F.when(at > 0, (pos + at).cast("int"))


def suffix(seq: Column, pos: Column) -> Column:
    """Events behind pos; NULL at a NULL position."""
    return F.slice(seq, pos + 1, F.greatest(F.size(seq) - pos, F.lit(0)))


def occurs(pl: Column, pr: Column, left: Column, right: Column, orientation: str = "either") -> Column:
    """Whether the pattern occurs in the pair: direct (pl in left, pr in right), mirrored, or either."""
    direct = is_subseq(pl, left) & is_subseq(pr, right)
    mirrored = is_subseq(pl, right) & is_subseq(pr, left)
    return {"direct": direct, "mirrored": mirrored, "either": direct | mirrored}[orientation]
