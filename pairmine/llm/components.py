"""Connected components of a graph of links, by rounds of star contraction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import detached, saved


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each batch's links cut down to a forest: as many links as nodes at most, the same components."""
    for b in batches:
        u, v = b.column("u").to_numpy(), b.column("v").to_numpy()
        nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
        root = list(range(len(nodes)))

        def find(i: int, root: list[int] = root) -> int:
            while root[i] != i:
                root[i] = root[root[i]]
                i = root[i]
            return i

        for i, j in zip(at[: len(u)].tolist(), at[len(u) :].tolist()):
            i, j = find(i), find(j)
            if i != j:
                root[max(i, j)] = min(i, j)
        top = np.array([find(i) for i in range(len(nodes))])
        keep = top != np.arange(len(nodes))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[top[keep]]), pa.array(nodes[keep])], names=["u", "v"])


def components(links: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component) for every node that a link has: the least node that links reach, which is itself included.

    Links of a batch are first cut to a forest, so a dense group costs its nodes. Then large-star and small-star rounds
    hang every node under a smaller one until nothing changes; each round joins the links with a minimum for each node
    and ends in a checkpoint. No link or component comes to the driver, only each round's count and sum;
    joins are kept from being broadcast, as a broadcast is built there.
    """
    e = links.where(F.col(a) != F.col(b)).select(F.least(a, b).cast("long").alias("u"), F.greatest(a, b).cast("long").alias("v"))
    e = detached(e.mapInArrow(_forest, "u long, v long").distinct())
    before = None
    while True:
        # large star: all larger neighbours of a node go under the least node of its neighbourhood
        both = e.unionAll(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = saved(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")))
        e = both.where("v > u").join(least.hint("merge"), "u").select(F.col("m").alias("u"), "v").where("u <> v").distinct()
        e = detached(e)
        # small star: a node and its smaller neighbours go under the least of them
        least = saved(e.groupBy("v").agg(F.min("u").alias("m")))
        e = e.join(least.hint("merge"), "v").select("m", F.when(F.col("u") == F.col("m"), F.col("v")).otherwise(F.col("u")).alias("v"))
        e = e.unionAll(least.select("m", "v")).where("m <> v").select(F.col("m").alias("u"), "v").distinct()
        e = detached(e)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if tuple(now) == before:
            break
        before = tuple(now)
    return e.select(F.col("v").alias("node"), F.col("u").alias("component")).unionAll(e.select("u", "u").distinct().toDF("node", "component"))
