"""Growth of patterns level by level: base patterns, children, and the three visiting schemes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.io import checkpoint
from . import project, support


def frequent_events(pairs: DataFrame, min_sup: int, orientation: str = "either") -> DataFrame:
    """(ev) of the events that are in min_sup pairs; no other can be in a frequent pattern."""
    return (
        pairs.select(F.explode(F.array_distinct(F.concat("left", "right"))).alias("ev")).groupBy("ev").count().where(F.col("count") >= min_sup).select("ev")
    )


#: Frequent events up to this many are put into the plan as a constant; more are joined.
INLINE = 20_000


def reduce_pairs(pairs: DataFrame, min_sup: int) -> DataFrame:
    """pairs without the events that no frequent pattern can have. Rows stay, also emptied ones."""
    events = frequent_events(pairs, min_sup)
    few = [r["ev"] for r in events.limit(INLINE + 1).collect()]
    if len(few) <= INLINE:
        listed = ",".join(map(str, sorted(few))) or "NULL"
        keep = lambda c: F.expr(f"filter({c}, x -> x IN ({listed}))").alias(c)  # noqa: E731  # a look-up by hash
        return pairs.select("pair_id", keep("left"), keep("right"), "label")
    flat = pairs.select("pair_id", F.explode(F.array_distinct(F.concat("left", "right"))).alias("ev")).join(events, "ev")
    known = flat.groupBy("pair_id").agg(F.collect_list("ev").alias("known"))
    joined = pairs.join(known, "pair_id", "left").withColumn("known", F.coalesce("known", F.array().cast("array<int>")))
    keep = lambda c: F.filter(c, lambda x: F.array_contains("known", x)).alias(c)
    return joined.select("pair_id", keep("left"), keep("right"), "label")


def base_of_pair(scheme: str, orientation: str) -> Column:
    """Distinct size-2 patterns of a pair as structs (a, b)."""
    l, r = F.array_distinct("left"), F.array_distinct("right")
    cross = F.flatten(F.transform(l, lambda a: F.transform(r, lambda b: F.struct(a.alias("a"), b.alias("b")))))
    if orientation == "direct":
        return cross
    # (a, b) comes twice where b is on the left and a on the right as well; one of the two stays
    both = lambda x: F.array_contains(l, x["b"]) & F.array_contains(r, x["a"])
    if scheme == "canonical":
        once = F.filter(cross, lambda x: (x["a"] <= x["b"]) | ~both(x))
        return F.transform(once, lambda x: F.struct(F.least(x["a"], x["b"]).alias("a"), F.greatest(x["a"], x["b"]).alias("b")))
    mirror = F.transform(F.filter(cross, lambda x: ~both(x)), lambda x: F.struct(x["b"].alias("a"), x["a"].alias("b")))
    return F.concat(cross, mirror)


def base(pairs: DataFrame, keep: Column, scheme: str = "canonical", orientation: str = "either") -> DataFrame:
    """(pid, pl, pr, phase, p, q, sup) of the size-2 patterns that keep (a condition on p, q, sup) lets through.

    Every one starts in phase R, in which both sides may grow.
    """
    one = pairs.select("label", *project.weights(pairs), F.explode(base_of_pair(scheme, orientation)).alias("x"))
    n = one.groupBy("x.a", "x.b").agg(F.sum("label").cast("long").alias("p"), project.counted(pairs).alias("sup"))
    n = n.withColumn("q", F.col("sup") - F.col("p")).where(keep)
    return named(n.select(F.array("a").alias("pl"), F.array("b").alias("pr"), F.lit("R").alias("phase"), "p", "q", "sup"))


def named(patterns: DataFrame) -> DataFrame:
    """With pid."""
    return patterns.select(pattern_id().alias("pid"), *patterns.columns)


def pattern_id() -> Column:
    """Hash of (pl, pr). Arrays are hashed as the run of their elements, so the border between the two goes in as well."""
    return F.xxhash64(F.size("pl"), F.col("pl"), F.col("pr"))


def base_rows(pairs: DataFrame, patterns: DataFrame, scheme: str, orientation: str, broadcast: bool) -> DataFrame:
    """Projection rows of the base patterns: each pair finds its own patterns by their two events."""
    one = pairs.select("pair_id", "label", "left", "right", *project.weights(pairs), F.explode(base_of_pair(scheme, orientation)).alias("x"))
    keys = patterns.select("pid", F.get("pl", F.lit(0)).alias("a"), F.get("pr", F.lit(0)).alias("b"))
    met = one.select("*", "x.a", "x.b").drop("x").join(F.broadcast(keys) if broadcast else keys, ["a", "b"])

    def first(seq: str, e: str) -> Column:
        at = F.array_position(seq, F.col(e))
        return F.when(at > 0, at.cast("int"))

    o0 = project.position(first("left", "a"), first("right", "b"))
    o1 = project.position(first("right", "a"), first("left", "b")) if orientation == "either" else F.lit(None).cast("struct<l:int,r:int>")
    return met.select("pid", "pair_id", "label", "left", "right", *project.weights(pairs), o0.alias("o0"), o1.alias("o1"))


def expand(counts: DataFrame, patterns: DataFrame, keep: Column, scheme: str = "canonical", orientation: str = "either") -> DataFrame:
    """Children (parent, side, ev, pid, pl, pr, phase, p, q, sup) of patterns, from the counts of their appends.

    basic: both sides of any pattern, so patterns come by every interleaving. ordered: the right side only until the left
    has grown. canonical: ordered, and only patterns with pl <= pr, which every canonical pattern is reached through.
    """
    c = counts.withColumn("q", F.col("sup") - F.col("p")).where(keep)
    c = c.select(F.col("pid").alias("parent"), "side", "ev", "p", "q", "sup")
    up = patterns.select(F.col("pid").alias("parent"), "pl", "pr", "phase")
    out = c.join(up, "parent")
    if scheme != "basic":
        out = out.where("side = 'L' or phase = 'R'")
    left = F.col("side") == "L"
    out = out.withColumn("pl", F.when(left, F.array_append("pl", F.col("ev"))).otherwise(F.col("pl"))).withColumn("pr", F.when(left, F.col("pr")).otherwise(F.array_append("pr", F.col("ev"))))
    if scheme == "canonical" and orientation == "either":
        out = out.where("pl <= pr")
    phase = F.lit("R") if scheme == "basic" else F.when(left, "L").otherwise("R")
    return out.select("parent", "side", "ev", pattern_id().alias("pid"), "pl", "pr", phase.alias("phase"), "p", "q", "sup")


def visit_counts(pairs: DataFrame, min_sup: int, scheme: str, orientation: str = "either") -> list[tuple[int, int, int]]:
    """(events, visits, distinct patterns) of each level of a scheme; basic visits a pattern by every interleaving that reaches it.

    Visits are counted by weights: a pattern's are the sum of its parents', which is what walking the tree would count.
    """
    keep = support.frequent(min_sup)
    pats = checkpoint(base(pairs, keep, scheme, orientation).withColumn("visits", F.lit(1).cast("long")))
    n = distinct_ids(pats)
    rows = checkpoint(base_rows(pairs, pats, scheme, orientation, n <= BROADCAST))
    out, size = [], 2
    while n:
        out.append((size, int(pats.agg(F.sum("visits")).first()[0]), n))
        kids = expand(project.append_counts(rows), pats, keep, scheme, orientation)
        kids = checkpoint(kids.join(pats.select(F.col("pid").alias("parent"), "visits"), "parent"))
        one = checkpoint(kids.dropDuplicates(["pid"]))
        rows = checkpoint(kid_rows(rows, one, one.count()))
        pats = checkpoint(kids.groupBy("pl", "pr").agg(F.sum("visits").alias("visits"), *[F.first(c).alias(c) for c in ("pid", "phase", "p", "q", "sup")]))
        n = distinct_ids(pats)
        size += 1
    return out


#: Children up to this many are broadcast to the frontier's rows.
BROADCAST = 200_000


def distinct_ids(patterns: DataFrame) -> int:
    """Number of patterns; two of one id, which would be merged, are an error."""
    r = patterns.agg(F.count("*").alias("n"), F.countDistinct("pid").alias("ids")).first()
    if r["n"] != r["ids"]:
        raise RuntimeError(f"{r['n'] - r['ids']} patterns share the 64-bit id of another")
    return r["n"]


def kid_rows(rows: DataFrame, kids: DataFrame, n: int) -> DataFrame:
    """The projection rows of children (parent, side, ev, pid), from their parents' rows.

    Up to BROADCAST children are broadcast, and a row meets them where it is. More are gathered by parent first, so that
    a row crosses the exchange once with all its parent's children, and not once for each of its events.
    """
    k = kids.select(F.col("parent").alias("pid"), "side", "ev", F.col("pid").alias("__kid"))
    if n <= BROADCAST:
        out = project.appends(rows).join(F.broadcast(k), ["pid", "side", "ev"])
        return project.advance(out.drop("pid").withColumnRenamed("__kid", "pid"))
    by = k.groupBy("pid").agg(F.collect_list(F.struct("side", "ev", "__kid")).alias("__kids"))
    met = rows.join(by.hint("merge"), "pid").drop("pid")
    can = F.filter("__kids", lambda x: F.array_contains(F.when(x["side"] == "L", project.append_events("L")).otherwise(project.append_events("R")), x["ev"]))
    met = met.withColumn("__kids", can).withColumn("__x", F.explode("__kids"))
    return project.advance(met.select(F.col("__x.__kid").alias("pid"), "pair_id", "label", "left", "right", *project.weights(rows), "o0", "o1", F.col("__x.side").alias("side"), F.col("__x.ev").alias("ev")))
