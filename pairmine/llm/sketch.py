"""Bottom-k sketches of word shingles: resemblance, containment and distinct counts from fingerprints that merge.

Main path: DataFrame expressions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import parts_for

#: Hashes kept, words of a shingle, bits of a hash.
K, WORDS, BITS = 64, 5, 48
_BLANKS = " \t\n\x0b\x0c\r"


def with_sketch(df: DataFrame, text: str, out: str, *, k: int = K, n_words: int = WORDS) -> DataFrame:
    """df plus `out`: the k least distinct hashes of the n_words-word shingles of column text, rising.

    Case doesn't count, nor how many blanks are between words. A text of fewer words is one shingle; null, empty and
    blank texts have an empty sketch.
    """
    trimmed = F.btrim(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(_BLANKS))
    ws = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, r"[\x20\x09-\x0D]+"))
    df = df.withColumn("__h", F.transform(ws, lambda w: F.xxhash64(w)))
    n = F.size("__h")
    many = F.transform(F.sequence(F.lit(0), n - n_words), lambda i: F.shiftrightunsigned(F.xxhash64(*[F.get("__h", i + j) for j in range(n_words)]), 64 - BITS))
    one = F.array(F.shiftrightunsigned(F.xxhash64("__h"), 64 - BITS))
    none = F.array().cast("array<bigint>")
    df = df.withColumn("__s", F.when(n >= n_words, many).when(n > 0, one).otherwise(none))
    return df.withColumn(out, F.slice(F.sort_array(F.array_distinct("__s")), 1, k)).drop("__h", "__s")


def merged(a: Column, b: Column, k: int = K) -> Column:
    """The sketch of the union of two sets."""
    return F.slice(F.sort_array(F.array_union(a, b)), 1, k)


def merge_groups(df: DataFrame, by: list[str], sketch: str, k: int = K) -> DataFrame:
    """One sketch for each group: the k least of all its hashes. The rank limit cuts on the map side too, so a hot group sends k rows a task."""
    rows = df.select(*by, F.explode(sketch).alias("__x")).distinct()
    rows = rows.withColumn("__n", F.row_number().over(Window.partitionBy(*by).orderBy("__x"))).where(F.col("__n") <= k)
    return rows.groupBy(*by).agg(F.sort_array(F.collect_list("__x")).alias(sketch))


def resemblance(a: Column, b: Column, k: int = K) -> Column:
    """Estimated share of common shingles: of the k least of the union, those in both. Two empty sketches are alike."""
    u = merged(a, b, k)
    return F.when(F.size(u) == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(F.array_intersect(u, a), b)) / F.size(u))


def distinct(a: Column, k: int = K) -> Column:
    """Estimated distinct shingles: exact below k, else by the k-th least hash."""
    return F.when(F.size(a) < k, F.size(a).cast("double")).otherwise((k - 1) * float(1 << BITS) / F.element_at(a, -1))


def containment(a: Column, b: Column, k: int = K) -> Column:
    """Estimated share of a's shingles that b has; 1 for an empty a."""
    j, na, nb = resemblance(a, b, k), distinct(a, k), distinct(b, k)
    return F.when(F.size(a) == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), j * (na + nb) / ((1 + j) * na)))


def as_text(a: Column) -> Column:
    return F.array_join(F.transform(a, lambda x: F.lpad(F.lower(F.hex(x)), BITS // 4, "0")), "")


def with_next(docs: DataFrame, parts: int) -> DataFrame:
    """(doc_id, t, __p, __own, __order...) in slices of doc_id, each slice followed by the first row of the next.

    The slices' bounds are quantiles of doc_id. A slice's first row also goes to the slice above it, marked, so that each
    row's successor by falling doc_id stands in its own slice; the successor of the last row is the first of all. Bounds
    and the largest id of each slice, a number a slice, come to the driver.
    """
    spread = min(4 * parts, 20_000)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("t"))
    rows = rows.withColumn("__id", F.coalesce("doc_id", F.lit(-(1 << 63))))
    cuts = rows.select(F.percentile_approx("__id", [i / spread for i in range(1, spread)], 10 * spread).alias("q")).first()["q"] or []
    cuts = sorted(set(cuts))
    slot = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c < F.col("__id"))) if cuts else F.lit(0)
    rows = rows.withColumn("__p", slot)
    top = {r["__p"]: r["m"] for r in rows.groupBy("__p").agg(F.max("__id").alias("m")).collect()}
    used = sorted(top)
    above = {p: used[i + 1] if i + 1 < len(used) else used[0] for i, p in enumerate(used)}
    if not used:
        return rows.withColumn("__own", F.lit(True))
    size = used[-1] + 1
    m = F.array(*[F.lit(top.get(i)).cast("long") for i in range(size)])
    to = F.array(*[F.lit(above.get(i)).cast("int") for i in range(size)])
    mine = F.struct(F.col("__p").alias("p"), F.lit(True).alias("own"))
    also = F.struct(F.get(to, F.col("__p")).alias("p"), F.lit(False).alias("own"))
    places = F.when(F.col("__id") == F.get(m, F.col("__p")), F.array(mine, also)).otherwise(F.array(mine))
    rows = rows.withColumn("__to", F.explode(places))
    return rows.select("doc_id", "t", "__id", F.col("__to.p").alias("__p"), F.col("__to.own").alias("__own"))


def fingerprints(docs: DataFrame, *, k: int = K, n_words: int = WORDS) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, n_shingles, in_edited) for every row.

    edited: the text with its last third (rounded down, code points) replaced by as much of the beginning of the next
    document's text, by falling doc_id, the first after the last; rows of one id follow each other by the text's hash.
    Null text is empty; a null id counts as the least. Texts move once, to slices of doc_id of like size.
    """
    parts = parts_for(docs)
    rows = with_next(docs, parts).repartition(parts, "__p")
    rows = with_sketch(rows.withColumn("__x", F.xxhash64("t")), "t", "__a", k=k, n_words=n_words)
    w = Window.partitionBy("__p").orderBy(F.col("__own").desc(), F.col("__id").desc(), "__x")
    rows = rows.withColumn("__next", F.lead(F.struct(F.col("t").alias("t"), F.col("__a").alias("a"))).over(w)).where("__own")
    n = F.length("t")
    cut = F.floor(n / 3).cast("int")
    rows = rows.withColumn("__e", F.concat(F.substr("t", F.lit(1), n - cut), F.substr(F.col("__next.t"), F.lit(1), cut)))
    rows = rows.select("doc_id", n.cast("long").alias("n_chars"), "__a", F.col("__next.a").alias("__n"), "__e")
    rows = with_sketch(rows, "__e", "__b", k=k, n_words=n_words)
    a, b = F.col("__a"), F.col("__b")
    return rows.select(
        "doc_id",
        "n_chars",
        F.sha2(F.col("__e").cast("binary"), 256).alias("edited_sha256"),
        as_text(a).alias("fingerprint"),
        as_text(b).alias("edited_fingerprint"),
        resemblance(a, b, k).alias("near_edited"),
        resemblance(a, F.col("__n"), k).alias("near_next"),
        distinct(a, k).alias("n_shingles"),
        containment(a, b, k).alias("in_edited"),
    )
