"""Synthetic pair tables: halved sequences with digest labels, patterns injected into digest-picked hosts, and a generator.

Every choice is a digest of its key and a seed, so a table is the same in any run, and on other engines.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .pairs import halves, number


def base(seqs: DataFrame, seed: int = 1, first: int | None = None) -> DataFrame:
    """Pairs of (key, seq): halves, with a label bit of the key's digest. first keeps that many, the least by another digest."""
    if first is not None:
        seqs = seqs.orderBy(number(F.col("key"), f"{seed}d"), "key").limit(first)
    rows = seqs.select(F.col("key").alias("pair_id"), "seq", (number(F.col("key"), f"{seed}y") % 2).cast("int").alias("label"))
    return halves(rows).select("pair_id", "left", "right", "label")


def patterns(spark: SparkSession, pnum: int, psize: int, n_events: int, seed: int = 1) -> DataFrame:
    """(j, cls, pl, pr): pnum patterns of 2 to psize events of 1..n_events, halved; even ones are for the positive class."""
    j = spark.range(pnum).select(F.col("id").cast("int").alias("j"))
    size = (2 + number(F.col("j"), f"{seed}s") % (psize - 1)).cast("int")
    ev = F.transform(F.sequence(F.lit(1), F.col("n")), lambda i: (number(F.concat_ws(":", F.col("j").cast("string"), i.cast("string")), f"{seed}e") % n_events + 1).cast("int"))
    rows = j.withColumn("n", size).select("j", (1 - F.col("j") % 2).alias("cls"), ev.alias("seq"))
    return halves(rows).select("j", "cls", F.col("left").alias("pl"), F.col("right").alias("pr"))


def inject(pairs: DataFrame, pats: DataFrame, pinst: int, seed: int = 1) -> DataFrame:
    """pairs with each pattern put into pinst pairs of its class, those of the least digests; order of all events is kept.

    An event of a pattern goes before a digest-picked place of its host's side; places of a pattern rise with its events.
    """
    h = number(F.concat_ws(":", F.col("pair_id").cast("string"), F.col("j").cast("string")), f"{seed}h")
    met = pairs.select("pair_id", "label", F.size("left").alias("nl"), F.size("right").alias("nr")).join(F.broadcast(pats), F.col("label") == F.col("cls"))
    rank = F.row_number().over(Window.partitionBy("j").orderBy("__h", "pair_id"))
    hosts = met.withColumn("__h", h).withColumn("__r", rank).where(F.col("__r") <= pinst)

    def put(seq: str, n: str, side: str) -> Column:
        key = lambda i: F.concat_ws(":", F.col("pair_id").cast("string"), F.col("j").cast("string"), F.lit(side), i.cast("string"))
        places = F.array_sort(F.transform(F.sequence(F.lit(1), F.size(seq)), lambda i: (number(key(i), f"{seed}p") % (F.col(n) + 1)).cast("int")))
        return F.zip_with(F.transform(places, lambda p: p * 2), F.transform(seq, lambda e, i: F.struct(i.alias("i"), e.alias("e"))), lambda p, x: F.struct(p.alias("at"), F.col("j").alias("j"), x["i"].alias("i"), x["e"].alias("e")))

    new = hosts.select("pair_id", put("pl", "nl", "L").alias("l"), put("pr", "nr", "R").alias("r"))
    new = new.groupBy("pair_id").agg(F.flatten(F.collect_list("l")).alias("l"), F.flatten(F.collect_list("r")).alias("r"))

    def merged(seq: str, more: str) -> Column:
        own = F.transform(seq, lambda e, i: F.struct((i * 2 + 1).alias("at"), F.lit(0).alias("j"), F.lit(0).alias("i"), e.alias("e")))
        return F.transform(F.array_sort(F.concat(own, F.coalesce(F.col(more), F.array().cast("array<struct<at:int,j:int,i:int,e:int>>")))), lambda x: x["e"])

    return pairs.join(new, "pair_id", "left").select("pair_id", merged("left", "l").alias("left"), merged("right", "r").alias("right"), "label")


def generate(spark: SparkSession, d: int, seed: int = 1, *, mean: int = 10, n_events: int = 1000, templates: int = 500, template: int = 4, corrupt: float = 0.25) -> DataFrame:
    """(key, seq): d sequences of single events in the manner of transaction generators.

    A pool of potentially frequent templates of 2 to 2 * template - 2 events has exponentially falling weights. A sequence
    has a length around mean (2 to 2 * mean - 2) and strings templates together until it has that many events; each event
    of a template is left out with the chance `corrupt`, and every fifth place is an event of its own. All choices are
    digests, so rows don't depend on their partition or on d.
    """
    ids = spark.range(d).select(F.col("id").alias("key"))
    n = (2 + number(F.col("key"), f"{seed}n") % (2 * mean - 3)).cast("int")
    unit = lambda c, tag: (number(c, f"{seed}{tag}") + 0.5) / float(1 << 32)
    slot = lambda *x: F.concat_ws(":", *[c.cast("string") for c in x])

    def events(i: Column) -> Column:
        t = F.least(F.lit(templates - 1), F.floor(-F.log(unit(slot(F.col("key"), i), "t")) * templates / 5)).cast("int")
        size = (2 + number(t, f"{seed}z") % (2 * template - 3)).cast("int")
        own = lambda j: number(slot(t, j), f"{seed}m") % n_events + 1
        kept = F.filter(F.sequence(F.lit(1), size), lambda j: unit(slot(F.col("key"), i, j), "c") >= corrupt)
        noise = F.array((number(slot(F.col("key"), i), f"{seed}g") % n_events + 1).cast("int"))
        return F.when(i % 5 == 0, noise).otherwise(F.transform(kept, lambda j: own(j).cast("int")))

    # templates may lose all their events, so there are more of them than events are wanted
    seq = F.flatten(F.transform(F.sequence(F.lit(1), F.col("n") + 5), events))
    return ids.withColumn("n", n).select("key", F.slice(seq, F.lit(1), F.col("n")).alias("seq"))
