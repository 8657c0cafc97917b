"""Support of given patterns, and the predicates on results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import score
from ..functions.occurrence import occurs

#: Patterns up to this many are broadcast to the pairs; more are matched by their events' postings.
BROADCAST = 100_000


def matches(pairs: DataFrame, patterns: DataFrame, orientation: str = "either") -> DataFrame:
    """(pl, pr, pair_id, label) of every occurrence of the patterns (pl, pr).

    A pair can only have a pattern if it has its first left and first right event, so those are the keys of an equi-join
    with the pairs' distinct events, and the subsequence tests run on what meets there.
    """
    pats = patterns.select("pl", "pr", F.get("pl", 0).alias("__a"), F.get("pr", 0).alias("__b"))
    few = pats.limit(BROADCAST + 1).count() <= BROADCAST
    events = F.array_distinct("left") if orientation == "direct" else F.array_distinct(F.concat("left", "right"))
    keyed = pairs.select("pair_id", "left", "right", "label", F.explode(events).alias("__a"))
    other = F.col("right") if orientation == "direct" else F.concat("left", "right")
    met = keyed.join(F.broadcast(pats) if few else pats, "__a").where(F.array_contains(other, F.col("__b")))
    return met.where(occurs(F.col("pl"), F.col("pr"), F.col("left"), F.col("right"), orientation)).select("pl", "pr", "pair_id", "label")


def count(pairs: DataFrame, patterns: DataFrame, orientation: str = "either") -> DataFrame:
    """(pl, pr, p, q, sup) for each distinct given pattern; one that occurs nowhere has zeros."""
    pats = patterns.select("pl", "pr").distinct()
    found = matches(pairs, pats, orientation).groupBy("pl", "pr").agg(F.sum("label").alias("p"), F.count("*").alias("sup"))
    out = pats.join(found, ["pl", "pr"], "left")
    p, sup = F.coalesce("p", F.lit(0)).cast("long"), F.coalesce("sup", F.lit(0)).cast("long")
    return out.select("pl", "pr", p.alias("p"), (sup - p).alias("q"), sup.alias("sup"))


def scored(counts: DataFrame, pos: int, neg: int) -> DataFrame:
    return counts.withColumn("gain", score.gain(F.col("p"), F.col("q"), pos, neg))


def frequent(min_sup: int) -> Column:
    return F.col("sup") >= min_sup


def discriminative(min_disc: float) -> Column:
    """A gain that equals the threshold but for rounding reaches it."""
    return F.lit(True) if min_disc <= 0 else F.col("gain") >= min_disc - 1e-12


def may_discriminate(pos: int, neg: int, min_disc: float) -> Column:
    """The gain bound as two integer comparisons."""
    p, q = score.bound_cutoffs(pos, neg, min_disc - 1e-12 if min_disc > 0 else 0)
    return (F.col("p") >= p) | (F.col("q") >= q)
