"""Pieces shared by the corpus operators: table access, sizing, checkpoints, bounded samples."""

from __future__ import annotations

import gc
import math
import tempfile
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but the six ASCII blanks.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_dir(spark: SparkSession) -> None:
    """Make checkpoint() usable: the session's shared folder. Where none is named, a private one serves a local master (tests) and is an error on a cluster."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isDefined():
        return
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and sc.master.split("[")[0] != "local":
        raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
    sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))


def saved(df: DataFrame) -> DataFrame:
    """df cut from its lineage by a reliable checkpoint in the shared folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def free(*frames: DataFrame) -> None:
    """Deletes the files of saved() frames that nothing will read again; then lets Spark drop the shuffle files that only they and frames already gone held.

    Spark cleans up after the driver's garbage collections, which are rare on a driver that has little to do.
    """
    for df in frames:
        spark = df.sparkSession
        plan = df._jdf.queryExecution().analyzed()
        if plan.getClass().getSimpleName() == "LogicalRDD" and plan.rdd().getCheckpointFile().isDefined():
            path = spark._jvm.org.apache.hadoop.fs.Path(plan.rdd().getCheckpointFile().get())
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    if frames:
        gc.collect()
        frames[0].sparkSession._jvm.System.gc()


def detached(df: DataFrame) -> DataFrame:
    """saved(df) without the optimizer's size estimate.

    A checkpoint keeps the estimate of what it was made of, and a join's estimate is the product of its sides', so in a
    loop of joins the number doubles its digits each round until it fills the driver. A frame made from the saved rows
    starts with none.
    """
    spark, kept = df.sparkSession, saved(df)._jdf
    return DataFrame(spark._jsparkSession.createDataFrame(kept.javaRDD(), kept.schema()), spark)


def parts_for(df: DataFrame, per_part: int = 12 << 20) -> int:
    """Partitions for a shuffle of all of df: by the optimizer's size estimate, at least the session's own number."""
    spark = df.sparkSession
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    if size >= 1 << 56:  # the optimizer doesn't know: a row counts as 4 KB
        size = df.count() << 12
    return max(least, min(200_000, math.ceil(size / per_part)))


def words(text: Column) -> Column:
    """Number of words; null counts as empty."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def held_out(doc_id: Column) -> Column:
    """True for the fold that no model may learn from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def stable_hash(*cols: Column) -> Column:
    return F.xxhash64(*cols)


def bounded_sample(rows: DataFrame, by: list[str], key: str, most: int) -> DataFrame:
    """At most `most` rows for each value of `by`, the same ones in any run: the smallest hash in each of `most` slots.

    The hash, not the text, goes through the aggregation; the returned frame holds `by` and `key` only.
    """
    h = F.xxhash64(F.lit("sample"), F.col(key))
    return (
        rows.where(F.col(key).isNotNull())
        .select(*by, key, h.alias("__h"))
        .groupBy(*by, F.pmod(F.col("__h"), F.lit(most)).alias("__slot"))
        .agg(F.min(F.struct("__h", key)).alias("__m"))
        .select(*by, F.col(f"__m.{key}").alias(key))
    )


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once: lambdas evaluate what they refer to again for every element."""
    return F.element_at(F.transform(F.array(value), body), 1)
