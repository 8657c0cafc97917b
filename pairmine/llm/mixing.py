"""Mixing sources to target weights: exponential keys, whole epochs first, then a weighted draw without replacement.

Main path: DataFrame expressions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import saved, words

#: Weights of the sources in code-point order, repeating.
WEIGHTS = (5.0, 2.0, 1.0)
#: A source is used at most so many times.
MAX_EPOCHS = 3
#: Buckets of the key in a source; only the bucket where the budget ends is ever sorted by rows.
BUCKETS = 1024
#: Up to so many sources, their table is broadcast; beyond, it is joined by a shuffle.
BROADCAST_SOURCES = 50_000


def uniform(doc_id: Column, seed: int) -> Column:
    """In (0, 1), from the digest of id and seed: the same on every engine."""
    text = F.concat_ws(":", F.coalesce(doc_id.cast("string"), F.lit("")), F.lit(str(seed)))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def source_targets(rows: DataFrame, weights: tuple[float, ...] = WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """(source, source_size, target) for rows of (source, size).

    Targets share the total of all sizes by weight. A target stops at max_epochs times its source; what is over goes to
    the others by weight, again and again. Its fixed point is min(cap, level * weight), and with the sources sorted by
    cap / weight the capped ones are a prefix, so one ordered pass finds the level.
    """
    per = rows.groupBy("source").agg(F.coalesce(F.sum("size"), F.lit(0)).cast("long").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    per = per.withColumn("w", F.element_at(F.array(*map(F.lit, map(float, weights))), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int")))
    per = per.withColumn("cap", (F.col("source_size") * max_epochs).cast("double"))
    by_ratio = Window.orderBy(F.col("cap") / F.col("w"), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    per = per.select(
        "source", "source_size", "w", "cap",
        F.sum("source_size").over(everything).cast("double").alias("total"),
        F.sum("w").over(everything).alias("all_w"),
        F.coalesce(F.sum("cap").over(before), F.lit(0.0)).alias("cap_before"),
        F.coalesce(F.sum("w").over(before), F.lit(0.0)).alias("w_before"),
    )
    capped = (F.col("total") - F.col("cap_before")) * F.col("w") >= F.col("cap") * (F.col("all_w") - F.col("w_before"))
    per = per.withColumn("capped", capped)
    left = F.max("total").over(everything) - F.sum(F.when(F.col("capped"), F.col("cap")).otherwise(0.0)).over(everything)
    free = F.sum(F.when(F.col("capped"), 0.0).otherwise(F.col("w"))).over(everything)
    return per.select("source", "source_size", F.when(F.col("capped"), F.col("cap")).otherwise(left / free * F.col("w")).alias("target"))


def mix(rows: DataFrame, *, weights: tuple[float, ...] = WEIGHTS, max_epochs: int = MAX_EPOCHS, seed: int = 17, buckets: int = BUCKETS) -> DataFrame:
    """rows plus source_size, target and taken (words that the mix takes of the row, repeats counted).

    rows: doc_id, source, size (words), quality (weight > 0; null or below: 1) and any others but those added here.
    Each source gets whole epochs while they fit its target. The rest is a weighted draw: each row's key is
    -ln(u) / quality, rows go by rising key, and the row in which the budget ends is taken in part. Equal rows have
    equal keys and are told apart by position only. Sizes of 0 take nothing; a null source is a source.
    An empty table gives an empty table.

    Only the one key bucket of a source in which its budget ends needs an order of rows, so a source that holds a third
    of all rows costs what its rows cost: sums by bucket are aggregated before the shuffle, and only rows of those buckets
    go through a window; all others are decided where they are.
    """
    quality = F.when(F.col("quality") > 0, F.col("quality")).otherwise(1.0)
    key = -F.log(uniform(F.col("doc_id"), seed)) / quality
    keyed = rows.withColumn("__key", key).withColumn("__bucket", F.least(F.lit(buckets - 1), F.floor((1 - F.exp(-F.col("__key"))) * buckets)).cast("int"))

    targets = source_targets(rows, weights, max_epochs)
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    targets = targets.withColumn("__epochs", epochs.cast("long"))
    targets = targets.withColumn("__rest", F.round(F.col("target") - F.col("__epochs") * F.col("source_size")).cast("long"))
    in_order = Window.partitionBy("source").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    sums = keyed.groupBy("source", "__bucket").agg(F.sum("size").alias("__sum")).withColumn("__upto", F.sum("__sum").over(in_order))
    # the last bucket that begins below the budget
    t = targets.alias("t").join(sums.alias("s"), F.expr("t.source <=> s.source"), "left")
    begins = F.col("s.__upto") - F.col("s.__sum")
    ends = (
        t.where(begins < F.col("t.__rest"))
        .groupBy(F.col("t.source").alias("source"))
        .agg(F.max(F.struct(F.col("s.__bucket").alias("b"), begins.alias("at"))).alias("__end"))
    )
    plan = saved(
        targets.alias("t").join(ends.alias("e"), F.expr("t.source <=> e.source"), "left")
        .select(F.col("t.source").alias("__source"), "source_size", "target", "__epochs", "__rest", F.coalesce(F.col("__end.b"), F.lit(-1)).alias("__b"), F.coalesce(F.col("__end.at"), F.lit(0)).alias("__at"))
    )
    few = plan.count() <= BROADCAST_SOURCES
    joined = keyed.join(F.broadcast(plan) if few else plan, F.expr("source <=> __source"), "left")
    whole = F.col("__epochs") * F.col("size")
    here = Window.partitionBy("source", "__bucket").orderBy("__key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    start = F.col("__at") + F.sum("size").over(here) - F.col("size")
    ends = joined.where("__bucket = __b").withColumn("taken", whole + F.least(F.col("size"), F.greatest(F.lit(0), F.col("__rest") - start)))
    other = joined.where("__bucket <> __b").withColumn("taken", whole + F.when(F.col("__bucket") < F.col("__b"), F.col("size")).otherwise(0))
    out = other.unionByName(ends).withColumn("taken", F.col("taken").cast("long"))
    return out.drop("__key", "__bucket", "__source", "__epochs", "__rest", "__b", "__at")


def quality_of(labels: DataFrame) -> DataFrame:
    """(doc_id, quality weight): 2 for documents marked good, 0.5 for bad; one row an id."""
    return labels.groupBy("doc_id").agg(F.when(F.max("quality") >= 1, 2.0).otherwise(0.5).alias("quality"))


def mix_documents(docs: DataFrame, labels: DataFrame | None = None, **options: object) -> DataFrame:
    """(doc_id, size, source_size, target, taken) for every row of docs; unlabelled rows have quality 1."""
    rows = docs.select("doc_id", "source", words(F.col("text")).alias("size"))
    if labels is None:
        rows = rows.withColumn("quality", F.lit(1.0))
    else:
        rows = rows.join(quality_of(labels.select("doc_id", "quality")), "doc_id", "left")
    return mix(saved(rows), **options).select("doc_id", "size", "source_size", "target", "taken")


def resample(docs: DataFrame, labels: DataFrame | None = None, **options: object) -> DataFrame:
    """docs as the mix has them: a row for each whole epoch, and one more, cut after its last taken word, for a part.

    The part is drawn by the quality of labels, as in mix_documents(); unlabelled rows have quality 1.
    Texts move once. A text taken in part keeps its first words, blanks as they were. Columns stay as they are;
    n_chars, if present, follows the text.
    """
    columns = docs.columns
    # the row goes as one struct, so none of its names clashes with those of the mix
    rows = docs.select(F.struct(*columns).alias("__row"), "doc_id", "source", words(F.col("text")).alias("size"))
    if labels is None:
        rows = rows.withColumn("quality", F.lit(1.0))
    else:
        rows = rows.join(quality_of(labels.select("doc_id", "quality")).hint("merge"), "doc_id", "left")
    out = mix(rows, **options).where(F.col("taken") > 0)
    whole, part = F.floor(F.col("taken") / F.col("size")).cast("int"), (F.col("taken") % F.col("size")).cast("int")
    ends = F.concat(F.array_repeat(F.lit(-1), whole), F.when(part > 0, F.array(part)).otherwise(F.array().cast("array<int>")))
    old = F.col("__row").getField("text")
    out = out.select("__row", F.explode(ends).alias("__cut"))
    bits = F.regexp_extract_all(old, F.lit(r"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+"), 0)
    text = F.when(F.col("__cut") < 0, old).otherwise(F.array_join(F.slice(bits, 1, F.greatest(F.col("__cut"), F.lit(1))), ""))
    out = out.withColumn("__new", text)
    made = {"text": F.col("__new")}
    if "n_chars" in columns:
        made["n_chars"] = F.length("__new").cast(docs.schema["n_chars"].dataType)
    return out.select(*[made.get(c, F.col("__row").getField(c)).alias(c) for c in columns])
