"""Conflict-constrained best-fit packing of documents into sequences of fixed length."""

from __future__ import annotations

import math
from bisect import bisect_left, insort
from collections.abc import Iterable, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import words

#: Words that a sequence holds.
CAPACITY = 2048
#: Documents packed together; the number of groups follows the input.
GROUP = 4096

SCHEMA = "doc_id long, piece int, first_word long, n_words long, bin_id string, bin_fill long"


def best_fit(sizes: Sequence[int], sources: Sequence[int], clusters: Sequence[int], capacity: int, *, source_conflicts: bool = True) -> list[int]:
    """Bin of each item, items of 1 to capacity words, taken by falling size.

    Open bins stand in order of what is left in them. The search begins at the least residual that holds the item and goes
    to the next larger ones until a bin has neither the item's source nor its cluster, so it ends at the tightest
    compatible bin; if there is none, a bin is opened. Sources and clusters of a bin are bits of two integers.
    A negative source or cluster conflicts with nothing.
    """
    bit_s: dict[int, int] = {}
    bit_c: dict[int, int] = {}
    open_bins: list[tuple[int, int]] = []
    has_s: list[int] = []
    has_c: list[int] = []
    out = [-1] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
        s = 1 << bit_s.setdefault(sources[i], len(bit_s)) if source_conflicts and sources[i] >= 0 else 0
        c = 1 << bit_c.setdefault(clusters[i], len(bit_c)) if clusters[i] >= 0 else 0
        at, n = bisect_left(open_bins, (sizes[i], -1)), len(open_bins)
        while at < n and (has_s[open_bins[at][1]] & s or has_c[open_bins[at][1]] & c):
            at += 1
        if at < n:
            left, b = open_bins.pop(at)
        else:
            left, b = capacity, len(has_s)
            has_s.append(0)
            has_c.append(0)
        has_s[b] |= s
        has_c[b] |= c
        out[i] = b
        if left > sizes[i]:
            insort(open_bins, (left - sizes[i], b))
    return out


def _pack_group(group: pd.DataFrame, capacity: int, source_conflicts: bool) -> pd.DataFrame:
    group = group.sort_values(["doc_id", "cluster", "size"], kind="stable", na_position="last")
    codes = pd.factorize(group["source"])[0], pd.factorize(group["cluster"])[0]
    items, rows = [], []  # (row of rows, size, source, cluster)
    full = 0
    for doc, size, s, c in zip(group["doc_id"], group["size"], *codes):
        pieces = max(1, math.ceil(size / capacity))
        for k in range(pieces):
            n = min(capacity, size - k * capacity)
            rows.append([doc, k, k * capacity, n, None, 0])
            if n == capacity:
                rows[-1][4:] = [f"f{full}", capacity]
                full += 1
            elif n > 0:
                items.append((len(rows) - 1, n, s, c))
    bins = best_fit([x[1] for x in items], [x[2] for x in items], [x[3] for x in items], capacity, source_conflicts=source_conflicts)
    fill: dict[int, int] = {}
    for b, x in zip(bins, items):
        fill[b] = fill.get(b, 0) + x[1]
    grp = group["grp"].iloc[0]
    for b, x in zip(bins, items):
        rows[x[0]][4:] = [f"b{b}", fill[b]]
    out = pd.DataFrame(rows, columns=["doc_id", "piece", "first_word", "n_words", "bin_id", "bin_fill"])
    out["bin_id"] = [None if b is None else f"{grp}-{b}" for b in out["bin_id"]]
    return out.astype({"doc_id": "Int64"})


def pack(docs: DataFrame, *, capacity: int = CAPACITY, group: int = GROUP, cluster: str | None = None, source_conflicts: bool = True) -> DataFrame:
    """A row for each piece of each document: doc_id, piece, first_word, n_words, bin_id, bin_fill (words in the bin).

    docs: doc_id, text, source; cluster names a column with the duplicate class, without one equal texts are a class.
    No bin holds two pieces of a source, nor two of a duplicate class, nor more than capacity words. A document of more
    words is cut at every capacity words; full pieces are bins of their own, the last one is packed. A document without
    words (or of null text) has one row, n_words 0, bin_id null. Null sources conflict with nothing. Repeated rows are
    packed as often as they come. Documents meet in groups by a hash of their id and a salt, of about `group` rows
    whatever the input's size, so a hot source or class is spread over all groups.
    """
    groups = max(1, math.ceil(docs.count() / group))
    same = F.xxhash64(F.coalesce(F.col("text"), F.lit(""))) if cluster is None else F.xxhash64(F.col(cluster))
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.when(F.col("source").isNotNull(), F.xxhash64("source")).alias("source"),
        same.alias("cluster"),
        words(F.col("text")).alias("size"),
        F.pmod(F.xxhash64(F.lit("pack"), F.col("doc_id"), F.xxhash64("text")), F.lit(groups)).cast("int").alias("grp"),
    )
    return rows.groupBy("grp").applyInPandas(lambda g: _pack_group(g, capacity, source_conflicts), SCHEMA)


def waste(sizes: Iterable[int], bins: Iterable[int], capacity: int) -> float:
    """Share of unused words over the bins."""
    total, used = 0, set()
    for n, b in zip(sizes, bins):
        total += n
        used.add(b)
    return 1 - total / (len(used) * capacity) if used else 0.0
