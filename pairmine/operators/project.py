"""The two-way projection: a row for each pattern and pair, with resume positions in both orientations.

o0: the left pattern consumed `l` events of the left sequence and the right pattern `r` of the right one. o1: the left
pattern in the right sequence, the right pattern in the left one. A dead orientation is NULL as a whole. A pair stays as
long as the pattern occurs, also when nothing is left behind it. Rows carry the pair's sequences, so a frontier never
has to be joined with the pair table again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.occurrence import first_end, next_pos, suffix


def counted(rows: DataFrame) -> Column:
    """How many pairs rows stand for: one each, or w of them where equal pairs were put into one row; label then counts the positive ones."""
    return F.sum("w").cast("long") if "w" in rows.columns else F.count("*")


def weights(rows: DataFrame) -> list[str]:
    return ["w"] if "w" in rows.columns else []


def position(l: Column, r: Column) -> Column:
    """struct(l, r), NULL unless both sides match."""
    return F.when(l.isNotNull() & r.isNotNull(), F.struct(l.cast("int").alias("l"), r.cast("int").alias("r")))


def project(pairs: DataFrame, patterns: DataFrame, orientation: str = "either", broadcast: bool = False) -> DataFrame:
    """(pl, pr, pair_id, label, left, right, o0, o1) of every pair in which a pattern occurs, from scratch.

    Pairs meet the patterns that begin with one of their events; broadcast is for patterns of a checked number.
    """
    pats = patterns.select("pl", "pr", F.get("pl", F.lit(0)).alias("__a"))
    events = F.array_distinct("left") if orientation == "direct" else F.array_distinct(F.concat("left", "right"))
    met = pairs.select("pair_id", "label", "left", "right", *weights(pairs), F.explode(events).alias("__a")).join(F.broadcast(pats) if broadcast else pats, "__a")
    o0 = position(first_end(F.col("pl"), F.col("left")), first_end(F.col("pr"), F.col("right")))
    o1 = position(first_end(F.col("pl"), F.col("right")), first_end(F.col("pr"), F.col("left"))) if orientation == "either" else F.lit(None).cast("struct<l:int,r:int>")
    rows = met.select("pl", "pr", "pair_id", "label", "left", "right", *weights(pairs), o0.alias("o0"), o1.alias("o1"))
    return rows.where("o0 is not null or o1 is not null")


def support(rows: DataFrame) -> DataFrame:
    """(pl, pr, p, q, sup): there is one row a pair or a kind of pairs, so rows are counted."""
    p = F.sum("label").cast("long")
    return rows.groupBy("pl", "pr").agg(p.alias("p"), (counted(rows) - p).alias("q"), counted(rows).alias("sup"))


def suffixes(rows: DataFrame) -> DataFrame:
    """The readable form: the two suffix couples, and 1-based resume indices, NULL where an orientation is dead."""
    return rows.select(
        "pl", "pr", "pair_id",
        suffix(F.col("left"), F.col("o0.l")).alias("first_left"), suffix(F.col("right"), F.col("o0.r")).alias("first_right"),
        suffix(F.col("right"), F.col("o1.l")).alias("second_left"), suffix(F.col("left"), F.col("o1.r")).alias("second_right"),
        (F.col("o0.l") + 1).alias("first_idx_l"), (F.col("o0.r") + 1).alias("first_idx_r"),
    )


def append_events(side: str) -> Column:
    """Distinct events behind the projection on a pattern's side ('L' or 'R'), over the live orientations."""
    none = F.array().cast("array<int>")
    a, b, f = ("left", "right", "l") if side == "L" else ("right", "left", "r")
    first, second = suffix(F.col(a), F.col(f"o0.{f}")), suffix(F.col(b), F.col(f"o1.{f}"))
    return F.array_distinct(F.concat(F.coalesce(first, none), F.coalesce(second, none)))


def appends(rows: DataFrame, sides: Column | None = None) -> DataFrame:
    """rows with (side, ev) for each event that a pair lets the pattern append; sides: condition for the right side (default: both)."""
    tag = lambda s: F.transform(append_events(s), lambda e: F.struct(F.lit(s).alias("side"), e.alias("ev")))
    right = tag("R") if sides is None else F.when(sides, tag("R")).otherwise(F.array().cast("array<struct<side:string,ev:int>>"))
    return rows.withColumn("__x", F.explode(F.concat(tag("L"), right))).withColumn("side", F.col("__x.side")).withColumn("ev", F.col("__x.ev")).drop("__x")


def append_counts(rows: DataFrame, key: str = "pid") -> DataFrame:
    """(key, side, ev, p, sup): supports of all patterns one append larger; counters combine before the shuffle."""
    return appends(rows).groupBy(key, "side", "ev").agg(F.sum("label").cast("long").alias("p"), counted(rows).alias("sup"))


def advance(rows: DataFrame) -> DataFrame:
    """rows with (side, ev) moved on by that append; pairs that lose both orientations go."""

    def moved(o: str, a: str, b: str) -> Column:
        l, r = F.col(f"{o}.l"), F.col(f"{o}.r")
        nl = F.when(F.col("side") == "L", next_pos(F.col(a), l, F.col("ev"))).otherwise(l)
        nr = F.when(F.col("side") == "R", next_pos(F.col(b), r, F.col("ev"))).otherwise(r)
        return position(nl, nr)

    out = rows.withColumn("__n0", moved("o0", "left", "right")).withColumn("__n1", moved("o1", "right", "left"))
    out = out.withColumn("o0", F.col("__n0")).withColumn("o1", F.col("__n1")).drop("__n0", "__n1")
    return out.where("o0 is not null or o1 is not null")
