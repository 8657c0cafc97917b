"""Readers, writers, checkpoints and rendering."""

from __future__ import annotations

import tempfile

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PAIRS = "pair_id long, left array<int>, right array<int>, label int"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table, only the columns asked for."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names. Where it is unset, a private one for a local master; on a cluster that is an error, as executors don't see each other's folders."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.sparkContext.master.split("[")[0] == "local":
        raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
    global _PRIVATE
    _PRIVATE = _PRIVATE or tempfile.mkdtemp(prefix="checkpoints-")
    return _PRIVATE


_PRIVATE: str | None = None


def checkpoint(df: DataFrame) -> DataFrame:
    """df cut from its lineage, in the shared folder.

    A checkpoint keeps the optimizer's size estimate, and a join's is the product of its sides', so over the levels of a
    run it would double its digits until it fills the driver. The frame returned is made from the saved rows and has none.
    """
    spark = df.sparkSession
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(shared_folder(spark))
    kept = df.checkpoint()._jdf
    return DataFrame(spark._jsparkSession.createDataFrame(kept.javaRDD(), kept.schema()), spark)


def _events(c: Column) -> Column:
    kept = F.filter(F.split(F.trim(F.coalesce(c, F.lit(""))), r"[\s,]+"), lambda x: x != "")
    return F.transform(kept, lambda x: x.cast("int"))


def read_pairs(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """Pairs from parquet or orc as they are; from json, csv (with header) or text lines `left;right;label`, sequences as codes apart by commas or blanks. Text lines get numbers of their own, so equal lines stay apart."""
    if fmt in ("parquet", "orc"):
        return spark.read.format(fmt).load(path)
    if fmt == "json":
        raw = spark.read.schema("pair_id long, left array<int>, right array<int>, label int").json(path)
        return clean(raw)
    if fmt == "csv":
        raw = spark.read.schema("pair_id long, left string, right string, label int").option("header", True).csv(path)
    elif fmt == "text":
        bits = F.split("value", ";")
        raw = spark.read.text(path).select(F.monotonically_increasing_id().alias("pair_id"), F.get(bits, 0).alias("left"), F.get(bits, 1).alias("right"), F.trim(F.get(bits, 2)).cast("int").alias("label"))
    else:
        raise ValueError(f"unknown format {fmt}")
    return clean(raw.select("pair_id", _events(F.col("left")).alias("left"), _events(F.col("right")).alias("right"), "label"))


def clean(pairs: DataFrame) -> DataFrame:
    """Null sequences as empty ones, null events dropped; a null label is an error when its row is read."""
    fix = lambda c: F.filter(F.coalesce(F.col(c), F.array().cast("array<int>")), lambda x: x.isNotNull())
    label = F.when(F.col("label").isNull(), F.raise_error(F.lit("a pair without a label")).cast("int")).otherwise(F.col("label"))
    return pairs.select("pair_id", fix("left").alias("left"), fix("right").alias("right"), label.cast("int").alias("label"))


def write_pairs(pairs: DataFrame, *, path: str | None = None, table_name: str | None = None, buckets: int = 64) -> None:
    """To parquet by label, or to a table in buckets of pair_id, so that joins on it need no exchange. Rows are appended."""
    if table_name:
        pairs.write.mode("append").bucketBy(buckets, "pair_id").sortBy("pair_id").format("parquet").saveAsTable(table_name)
    else:
        pairs.write.mode("append").partitionBy("label").parquet(path)


def write_patterns(patterns: DataFrame, path: str) -> None:
    """To parquet, by falling support."""
    patterns.orderBy(F.col("sup").desc(), "pl", "pr").write.mode("overwrite").parquet(path)


def render(codes: Column, dictionary: Column) -> Column:
    """Events of a sequence as text, by a map from code to token."""
    return F.array_join(F.transform(codes, lambda c: F.element_at(dictionary, c)), " ")


def flat(result: DataFrame, digits: int = 6) -> DataFrame:
    """A result in the form that is compared: sequences as codes joined by commas, gain rounded."""
    text = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c)
    keep = [c for c in result.columns if c not in ("pl", "pr", "gain")]
    gain = [F.round("gain", digits).alias("gain")] if "gain" in result.columns else []
    return result.select(text("pl"), text("pr"), *keep, *gain)
