"""Tokens to order-preserving integer codes and back."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .io import checkpoint


def fit(rows: DataFrame, *columns: str, min_freq: int = 1, weight: str | None = None) -> DataFrame:
    """(code, token, freq) over the token arrays in columns: codes 1.. in token order; rarer tokens than min_freq have none. A row counts as often as its column weight says.

    Codes are dense without a global window: tokens are dealt by range and sorted there, and a part's codes begin after
    the counts of the parts before it.
    """
    one = None
    for c in columns:
        t = rows.select(F.explode(c).alias("token"), (F.col(weight) if weight else F.lit(1)).alias("n"))
        one = t if one is None else one.unionAll(t)
    n = one.groupBy("token").agg(F.sum("n").alias("freq")).where(F.col("freq") >= min_freq)
    dealt = checkpoint(n.repartitionByRange("token").sortWithinPartitions("token").withColumn("__id", F.monotonically_increasing_id()))
    part, place = F.shiftright("__id", 33), F.col("__id").bitwiseAND((1 << 33) - 1)
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each part
    start = dealt.groupBy(part.alias("part")).agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    coded = dealt.withColumn("part", part).join(F.broadcast(start), "part")
    return coded.select((F.col("start") + place + 1).cast("int").alias("code"), "token", "freq")


#: Dictionaries up to this many entries go to the tasks as one list; larger ones are joined.
INLINE = 200_000


def _looked_up(batches: Iterator[pa.RecordBatch], columns: tuple[str, ...], table: Broadcast, kind: pa.DataType) -> Iterator[pa.RecordBatch]:
    """Batches with the arrays in columns by the places of their items in table's (items, values): one hashed look-up for all items of a batch. Unknown items are dropped, a null array stays."""
    items, values = (pa.ipc.open_stream(table.value).read_all().combine_chunks().column(i).combine_chunks() for i in (0, 1))
    for b in batches:
        for c in columns:
            i = b.schema.get_field_index(c)
            lists = b.column(i)
            n = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype("int64")
            at = pc.index_in(lists.flatten().cast(items.type), value_set=items)
            known = at.is_valid().to_numpy(zero_copy_only=False)
            before = np.concatenate([[0], np.cumsum(known)])[np.concatenate([[0], np.cumsum(n)])].astype("int32")
            new = pa.ListArray.from_arrays(pa.array(before), values.take(at.drop_null()).cast(kind), mask=lists.is_null())
            b = b.set_column(i, pa.field(c, new.type), new)
        yield b


def _mapped(rows: DataFrame, dictionary: DataFrame, item: str, value: str, *columns: str) -> DataFrame:
    """rows with the arrays in columns looked up in a dictionary of at most INLINE entries."""
    sink = pa.BufferOutputStream()
    table = dictionary.select(item, value).toArrow()
    with pa.ipc.new_stream(sink, table.schema) as w:
        w.write_table(table)
    shared = rows.sparkSession.sparkContext.broadcast(sink.getvalue().to_pybytes())
    kind = dictionary.schema[value].dataType
    schema = T.StructType([T.StructField(f.name, T.ArrayType(kind) if f.name in columns else f.dataType) for f in rows.schema])
    return rows.mapInArrow(partial(_looked_up, columns=columns, table=shared, kind=table.schema.field(value).type), schema)


def transform(rows: DataFrame, dictionary: DataFrame, *columns: str, key: str = "pair_id") -> DataFrame:
    """rows with each token array as codes, order and repeats kept; tokens that the dictionary lacks are dropped."""
    if dictionary.limit(INLINE + 1).count() <= INLINE:
        return _mapped(rows, dictionary, "token", "code", *columns)
    return joined(rows, dictionary, *columns, key=key)


def joined(rows: DataFrame, dictionary: DataFrame, *columns: str, key: str) -> DataFrame:
    """transform() by joins; key tells the rows apart."""
    kind = dictionary.schema["code"].dataType.simpleString()
    out = rows
    for c in columns:
        each = rows.select(key, F.posexplode(c).alias("at", "token")).join(dictionary.select("token", "code"), "token")
        seqs = each.groupBy(key).agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "code"))), lambda x: x["code"]).alias(c))
        out = out.drop(c).join(seqs, key, "left").withColumn(c, F.coalesce(c, F.array().cast(f"array<{kind}>")))
    return out.select(*rows.columns)


def inverse(rows: DataFrame, dictionary: DataFrame, *columns: str) -> DataFrame:
    """rows with each code array as tokens. Of a dictionary of over INLINE entries only the codes that the rows have are looked up, by a join."""
    if dictionary.limit(INLINE + 1).count() > INLINE:
        used = None
        for c in columns:
            one = rows.select(F.explode(c).alias("code"))
            used = one if used is None else used.unionAll(one)
        dictionary = checkpoint(dictionary.join(used.distinct(), "code", "left_semi"))
        if dictionary.count() > INLINE:
            back = dictionary.select(F.col("code").alias("token"), F.col("token").alias("code"))
            rows = checkpoint(rows.withColumn("__key", F.monotonically_increasing_id()))
            return joined(rows, back, *columns, key="__key").drop("__key")
    return _mapped(rows, dictionary, "code", "token", *columns)
