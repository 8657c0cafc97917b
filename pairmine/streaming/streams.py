"""Streams of events and pairs: windows into sequences, running supports of fixed patterns, flags, and resume positions.

Supports of fixed patterns add up over micro-batches; the frequent set does not, so it is mined anew from what a sink
has gathered. *_to_end() runs a query over what its source holds and returns the sink's rows.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.occurrence import occurs
from ..sources.io import shared_folder
from ..sources.pairs import event_code


def folder(spark: SparkSession) -> str:
    """A new folder in the shared place that spark.checkpoint.dir names."""
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def events(spark: SparkSession, d: str, delay: str = "1 day") -> DataFrame:
    """The events table as a stream with codes; events later than the delay behind the newest are dropped once state is closed."""
    path = f"{d}/events.parquet"
    schema = spark.read.parquet(path).schema
    folder_, _, name = path.rpartition("/")
    one = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder_)
    return one.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("code", event_code()).withWatermark("ts", delay)


def _sequence() -> Column:
    s = F.array_sort(F.collect_list(F.struct("ts", "event_id", "code")))
    return F.array_join(F.transform(s, lambda x: x["code"].cast("string")), ",").alias("seq")


def windowed(stream: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """(user_id, begins, seq) of tumbling windows, or sliding ones."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.groupBy("user_id", w.alias("w")).agg(_sequence()).select("user_id", F.col("w.start").alias("begins"), "seq")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    """(user_id, begins, seq) of sessions that end with a gap without events."""
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(_sequence()).select("user_id", F.col("w.start").alias("begins"), "seq")


def distinct_events(stream: DataFrame) -> DataFrame:
    """Without events of an id that came before within the stream's watermark."""
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def supports(stream: DataFrame, patterns: list[tuple[list[int], list[int]]]) -> DataFrame:
    """(pl, pr, p, sup): running supports of fixed patterns over a stream of pairs (left, right, label)."""
    hit = F.array(*[F.struct(F.array(*map(F.lit, a)).alias("pl"), F.array(*map(F.lit, b)).alias("pr")) for a, b in patterns])
    rows = stream.withColumn("x", F.explode(hit)).where(occurs(F.col("x.pl"), F.col("x.pr"), F.col("left"), F.col("right")))
    return rows.groupBy(F.col("x.pl").alias("pl"), F.col("x.pr").alias("pr")).agg(F.sum("label").cast("long").alias("p"), F.count("*").alias("sup"))


def flagged(stream: DataFrame, patterns: list[tuple[list[int], list[int]]]) -> DataFrame:
    """Pairs of a stream with the number of given patterns that they have: a stateless map."""
    n = sum((F.when(occurs(F.array(*map(F.lit, a)), F.array(*map(F.lit, b)), F.col("left"), F.col("right")), 1).otherwise(0) for a, b in patterns), F.lit(0))
    return stream.withColumn("hits", n)


def to_end(stream: DataFrame, mode: str) -> DataFrame:
    """The rows of a query's sink after all that its source holds. Complete results go through a memory table, others to Parquet in the shared folder."""
    spark = stream.sparkSession
    at = folder(spark)
    out = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True)
    if mode == "complete":

        def last(batch: DataFrame, i: int) -> None:
            batch.write.mode("overwrite").parquet(f"{at}/rows")

        q = out.foreachBatch(last).start()
    else:
        q = out.format("parquet").option("path", f"{at}/rows").start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/rows")


def support_to_end(pairs: DataFrame, patterns: list[tuple[list[int], list[int]]]) -> DataFrame:
    """supports() over a pair table that is written in four files and read as a stream, a file a micro-batch."""
    spark = pairs.sparkSession
    at = f"{folder(spark)}/pairs"
    pairs.repartition(4).write.parquet(at)
    stream = spark.readStream.schema(pairs.schema).option("maxFilesPerTrigger", 1).parquet(at)
    return to_end(supports(stream, patterns), "complete")


def windows_to_end(spark: SparkSession, d: str, width: str, slide: str | None = None) -> DataFrame:
    return to_end(windowed(events(spark, d), width, slide), "complete")


def distinct_to_end(rows: DataFrame, at: str, delay: str = "1 day") -> DataFrame:
    """distinct_events() over rows (event_id, ts, batch) that arrive in order of batch, a file each."""
    spark = rows.sparkSession
    path = f"{folder(spark)}/events"
    for b in sorted(r[0] for r in rows.select(at).distinct().collect()):  # a handful of batches
        rows.where(F.col(at) == b).coalesce(1).write.mode("append").parquet(f"{path}/{at}={b}")
    schema = rows.drop(at).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", False).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", True).parquet(path)
    return to_end(distinct_events(stream.withWatermark("ts", delay)), "append")


def flagged_to_end(pairs: DataFrame, patterns: list[tuple[list[int], list[int]]]) -> DataFrame:
    """flagged() over a pair table that is read as a stream."""
    spark = pairs.sparkSession
    at = f"{folder(spark)}/pairs"
    pairs.write.parquet(at)
    return to_end(flagged(spark.readStream.schema(pairs.schema).parquet(at), patterns), "append")


def remined(pairs: DataFrame, min_sup: float, min_disc: float) -> DataFrame:
    """remine() over a pair table that arrives in two parts, by pair_id's parity: the closed patterns after the last one."""
    spark = pairs.sparkSession
    at = folder(spark)
    for part in (0, 1):
        pairs.where(F.col("pair_id") % 2 == part).coalesce(1).write.mode("append").parquet(f"{at}/in")
        stream = spark.readStream.schema(pairs.schema).parquet(f"{at}/in")
        remine(stream, f"{at}/all", f"{at}/mined", min_sup, min_disc).option("checkpointLocation", f"{at}/state").start().awaitTermination()
    return spark.read.parquet(f"{at}/mined/batch=1")


def sessions_to_end(spark: SparkSession, d: str, gap: str) -> DataFrame:
    return to_end(sessions(events(spark, d), gap), "complete")


def resume(stream: DataFrame, wanted: list[int]) -> DataFrame:
    """(user_id, position, times): matched events of `wanted` so far, and how often it was completed; a state of two numbers a user."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        at, times = state.get if state.exists else (0, 0)
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        for code in rows["code"]:
            if code == wanted[at]:
                at += 1
                if at == len(wanted):
                    at, times = 0, times + 1
        state.update((at, times))
        yield pd.DataFrame({"user_id": [key[0]], "position": [at], "times": [times]})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id long, position int, times int", "position int, times int", "update", GroupStateTimeout.NoTimeout)


def resume_to_end(spark: SparkSession, d: str, wanted: list[int]) -> DataFrame:
    """The last state of each user."""
    at = folder(spark)
    out = resume(events(spark, d).select("user_id", "ts", "event_id", "code"), wanted)

    def put(batch: DataFrame, i: int) -> None:
        batch.withColumn("batch", F.lit(i)).write.mode("append").parquet(f"{at}/rows")

    q = out.writeStream.outputMode("update").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    rows = spark.read.schema("user_id long, position int, times int, batch int").parquet(f"{at}/rows")
    return rows.groupBy("user_id").agg(F.max_by(F.struct("position", "times"), "batch").alias("x")).select("user_id", "x.position", "x.times")


def remine(stream: DataFrame, path: str, mined: str, min_sup: float, min_disc: float):
    """A streaming query that appends each batch's pairs to path and mines closed patterns of all so far anew into mined."""
    from ..operators import mine
    from ..sources.io import write_patterns

    def put(batch: DataFrame, i: int) -> None:
        batch.write.mode("append").parquet(path)
        whole = batch.sparkSession.read.parquet(path)
        write_patterns(mine.closed(whole, min_sup, min_disc), f"{mined}/batch={i}")

    return stream.writeStream.trigger(availableNow=True).foreachBatch(put)
