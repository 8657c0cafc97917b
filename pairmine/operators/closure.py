"""Which events a pattern's supporting pairs all let it take: appends, insertions, and the closedness that follows.

Gap i of a pattern's side lies between the end of the leftmost embedding of its first i - 1 events and the place of event
i in the rightmost embedding: loose gaps take that over the whole sequence, tight ones inside the shortest prefix that has
the side. A pair's loose gap unites the live orientations, its tight gap intersects them.
"""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.canonical import covers
from . import project

GAPS = "array<struct<slot:int,ev:int>>"


def _leftmost(pat: Sequence[int], seq: Sequence[int]) -> list[int] | None:
    ends, at = [0], 0
    for e in pat:
        try:
            at = seq.index(e, at) + 1
        except ValueError:
            return None
        ends.append(at)
    return ends


def side_gaps(pat: Sequence[int], seq: Sequence[int], tight: bool) -> list[set[int]] | None:
    """Events in each gap of one side in one sequence; None where the side doesn't occur."""
    ends = _leftmost(pat, seq)
    if ends is None:
        return None
    at, out = (ends[-1] if tight else len(seq)), []
    for i in range(len(pat) - 1, -1, -1):
        at -= 1
        while seq[at] != pat[i]:
            at -= 1
        out.append(set(seq[ends[i] : at]))
    return out[::-1]


def pair_gaps(pl: Sequence[int], pr: Sequence[int], left: Sequence[int], right: Sequence[int], tight: bool, orientation: str = "either") -> list[set[int]] | None:
    """Gap sets of a pattern in a pair, the left side's slots first; None where it doesn't occur."""
    found = None
    for a, b in ((left, right), (right, left))[: 1 if orientation == "direct" else 2]:
        x = side_gaps(pl, a, tight)
        y = side_gaps(pr, b, tight) if x is not None else None
        if y is not None:
            now = x + y
            found = now if found is None else [(u & v) if tight else (u | v) for u, v in zip(found, now)]
    return found


def gaps(tight: bool, orientation: str = "either"):
    """Arrow function (pl, pr, left, right) -> array of (slot, ev); slots count from 1, the left side's first."""

    @F.pandas_udf(GAPS)
    def gap_events(pl: pd.Series, pr: pd.Series, left: pd.Series, right: pd.Series) -> pd.Series:
        def one(a, b, l, r) -> list[dict]:
            got = pair_gaps(a.tolist(), b.tolist(), l.tolist(), r.tolist(), tight, orientation)
            return [{"slot": i + 1, "ev": int(e)} for i, s in enumerate(got or []) for e in sorted(s)]

        return pd.Series([one(*x) for x in zip(pl, pr, left, right)])

    return gap_events


def forward_events(rows: DataFrame) -> DataFrame:
    """(pl, pr, side, ev): events that can be appended to that side in every supporting pair."""
    sup = project.support(rows).select("pl", "pr", "sup")
    one = project.appends(rows).groupBy("pl", "pr", "side", "ev").agg(project.counted(rows).alias("n"))
    return one.join(sup, ["pl", "pr"]).where("n = sup").select("pl", "pr", "side", "ev")


def gap_counts(rows: DataFrame, tight: bool, orientation: str = "either") -> DataFrame:
    """(pl, pr, slot, ev, n): supporting pairs with the event in the slot's gap."""
    found = rows.withColumn("__g", F.explode(gaps(tight, orientation)("pl", "pr", "left", "right")))
    return found.groupBy("pl", "pr", F.col("__g.slot").alias("slot"), F.col("__g.ev").alias("ev")).agg(project.counted(rows).alias("n"))


def backward_events(rows: DataFrame, tight: bool = False, orientation: str = "either") -> DataFrame:
    """(pl, pr, side, slot, ev): events that every supporting pair lets into that slot of that side."""
    sup = project.support(rows).select("pl", "pr", "sup")
    out = gap_counts(rows, tight, orientation).join(sup, ["pl", "pr"]).where("n = sup")
    left = F.size("pl")
    side = F.when(F.col("slot") <= left, "L").otherwise("R")
    return out.select("pl", "pr", side.alias("side"), F.when(F.col("slot") <= left, F.col("slot")).otherwise(F.col("slot") - left).alias("slot"), "ev")


def hopeless(rows: DataFrame, orientation: str = "either") -> DataFrame:
    """(pl, pr) of patterns of which neither they nor any that grow from them by appends are closed: some tight gap shares an event in all supporting pairs."""
    return backward_events(rows, True, orientation).select("pl", "pr").distinct()


def is_closed(rows: DataFrame, orientation: str = "either") -> DataFrame:
    """(pl, pr) of the projected patterns that nothing can be appended to or inserted into at the same support."""
    open_ = forward_events(rows).select("pl", "pr").unionAll(backward_events(rows, False, orientation).select("pl", "pr"))
    return rows.select("pl", "pr").distinct().join(open_.distinct(), ["pl", "pr"], "left_anti")


def filter_closed(result: DataFrame, orientation: str = "either") -> DataFrame:
    """result (pl, pr, p, q, ...) without patterns that a larger one of the same supports covers: the check after mining."""
    big = result.select(F.col("pl").alias("bl"), F.col("pr").alias("br"), F.col("p").alias("bp"), F.col("q").alias("bq"))
    same = (F.col("p") == F.col("bp")) & (F.col("q") == F.col("bq"))
    return result.join(big, same & covers(F.col("bl"), F.col("br"), F.col("pl"), F.col("pr"), orientation), "left_anti")


def equal_support(result: DataFrame, orientation: str = "either") -> DataFrame:
    """(sl, sr, bl, br, unlike) of the pairs of patterns of equal support of which the second contains the first; unlike: their supports by class or gains differ, which can't be."""
    small = result.select(F.col("pl").alias("sl"), F.col("pr").alias("sr"), "sup", F.col("p").alias("sp"), F.col("gain").alias("sg"))
    big = result.select(F.col("pl").alias("bl"), F.col("pr").alias("br"), "sup", F.col("p").alias("bp"), F.col("gain").alias("bg"))
    met = small.join(big, "sup").where(covers(F.col("bl"), F.col("br"), F.col("sl"), F.col("sr"), orientation))
    return met.select("sl", "sr", "bl", "br", ((F.col("sp") != F.col("bp")) | (F.abs(F.col("sg") - F.col("bg")) > 1e-9)).alias("unlike"))
