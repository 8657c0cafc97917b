"""Pair tables from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import text as T
from . import near
from .io import checkpoint, table

#: Priorities and statuses as digits.
STATUS = {"F": 1, "O": 2, "P": 3}
EVENTS = ("click", "view", "purchase", "signup", "error")


def number(key: Column, seed: int | str) -> Column:
    """0 to 2^32 - 1 from the digest of key and seed, the same on other engines."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", key.cast("string"), F.lit(str(seed))).cast("binary")), 1, 8), 16, 10).cast("long")


#: A digest's slice is its upper bits.
SLICES = 4096


def ranked(rows: DataFrame, digest: Column, *ties: str, by: str | None = None, out: str = "r") -> DataFrame:
    """rows with `out`, the place from 0 in the order of a digest (a number()) and ties, among all rows or those of a value of `by`.

    Rows are ordered within slices of the digest only; a slice begins after the counts of those before it, which are
    SLICES rows for each value of `by`. So no task sees all rows.
    """
    keys = [by] if by else []
    cut = rows.withColumn("__d", digest).withColumn("__s", F.floor(F.col("__d") / ((1 << 32) // SLICES)))
    each = cut.groupBy(*keys, "__s").agg(F.count("*").alias("__n"))
    before = Window.partitionBy(*keys).orderBy("__s").rowsBetween(Window.unboundedPreceding, -1)
    start = each.select(*keys, "__s", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__at"))
    inside = F.row_number().over(Window.partitionBy(*keys, "__s").orderBy("__d", *ties)) - 1
    placed = cut.withColumn("__i", inside).join(start.hint("merge"), [*keys, "__s"])
    return placed.withColumn(out, F.col("__at") + F.col("__i")).drop("__d", "__s", "__at", "__i")


def median(rows: DataFrame, column: str) -> float | None:
    """The exact median of a column of doubles (the mean of the two middle ones): counts of 4,096 equal intervals narrow the range until a few thousand values are left."""
    x = rows.select(F.col(column).cast("double").alias("x")).where("x is not null")
    n, low, high = x.agg(F.count("*"), F.min("x"), F.max("x")).first()
    if not n:
        return None

    def nth(k: int, low: float, high: float) -> float:
        part = x
        while low < high:
            width = (high - low) / 4096
            at = F.least(F.floor((F.col("x") - low) / width), F.lit(4095)) if width > 0 else F.lit(0)
            got = sorted(tuple(r) for r in part.groupBy(at.alias("b")).agg(F.count("*"), F.min("x"), F.max("x")).collect())
            for _, m, a, b in got:
                if k < m:
                    break
                k -= m
            if m <= 4096:
                return sorted(r[0] for r in part.where(F.col("x").between(a, b)).collect())[k]
            low, high = a, b
            part = x.where(F.col("x").between(a, b))
        return low

    a = nth((n - 1) // 2, low, high)
    return a if n % 2 else (a + nth(n // 2, low, high)) / 2


def in_order(order: list[str], code: str) -> Column:
    """Sequence of code by the order columns."""
    return F.transform(F.array_sort(F.collect_list(F.struct(*order, F.col(code).alias("__c")))), lambda x: x["__c"])


def halves(rows: DataFrame, seq: str = "seq") -> DataFrame:
    """rows with left, the first ceil(n/2) events, and right, the rest; sequences of one event go."""
    n = F.size(seq)
    half = F.ceil(n / 2).cast("int")
    out = rows.where(n >= 2).withColumn("left", F.slice(seq, F.lit(1), half)).withColumn("right", F.slice(seq, half + 1, F.greatest(n - half, F.lit(1))))
    return out.drop(seq)


def orders_pairs(spark: SparkSession, d: str) -> DataFrame:
    """A customer's order priorities by (date, key), halves; label: the segment is BUILDING."""
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    o = o.withColumn("code", F.substring("o_orderpriority", 1, 1).cast("int"))
    seqs = o.groupBy("o_custkey").agg(in_order(["o_orderdate", "o_orderkey"], "code").alias("seq"))
    c = table(spark, d, "customer", "c_custkey", "c_mktsegment")
    rows = seqs.join(c, F.col("o_custkey") == F.col("c_custkey"))
    return halves(rows.select(F.col("o_custkey").alias("pair_id"), "seq", (F.col("c_mktsegment") == "BUILDING").cast("int").alias("label"))).select("pair_id", "left", "right", "label")


def status_code(c: str) -> Column:
    out = F.lit(0)
    for k, v in STATUS.items():
        out = F.when(F.col(c) == k, v).otherwise(out)
    return out


def orders_direct(spark: SparkSession, d: str) -> DataFrame:
    """A customer's priorities against the same orders' statuses: an asymmetric pair."""
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_orderstatus")
    o = o.withColumn("code", F.substring("o_orderpriority", 1, 1).cast("int")).withColumn("status", status_code("o_orderstatus"))
    seqs = o.groupBy("o_custkey").agg(in_order(["o_orderdate", "o_orderkey"], "code").alias("left"), in_order(["o_orderdate", "o_orderkey"], "status").alias("right"))
    c = table(spark, d, "customer", "c_custkey", "c_mktsegment")
    rows = seqs.join(c, F.col("o_custkey") == F.col("c_custkey"))
    return rows.select(F.col("o_custkey").alias("pair_id"), "left", "right", (F.col("c_mktsegment") == "BUILDING").cast("int").alias("label"))


def _coded(spark: SparkSession, d: str, column: str) -> DataFrame:
    """(p_partkey, code): a part's value of column as its rank among the values."""
    p = table(spark, d, "part", "p_partkey", column)
    values = p.select(column).distinct()  # the alphabet, a few dozen values
    coded = values.withColumn("code", F.row_number().over(Window.orderBy(column)).cast("int"))
    return p.join(F.broadcast(coded), column).select("p_partkey", "code")


def order_sequences(spark: SparkSession, d: str, column: str) -> DataFrame:
    """(key, seq): codes of an order's parts by line. Line numbers repeat, so the order goes on over the other columns."""
    more = ["l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice"]
    li = table(spark, d, "lineitem", "l_orderkey", *more)
    rows = li.join(_coded(spark, d, column), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy(F.col("l_orderkey").alias("key")).agg(in_order(more, "code").alias("seq"))


def lineitem_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Part types of an order's lines, halves; label: the order's status is F."""
    o = table(spark, d, "orders", "o_orderkey", "o_orderstatus")
    rows = order_sequences(spark, d, "p_type").join(o, F.col("key") == F.col("o_orderkey"))
    return halves(rows.select(F.col("key").alias("pair_id"), "seq", (F.col("o_orderstatus") == "F").cast("int").alias("label"))).select("pair_id", "left", "right", "label")


def event_code() -> Column:
    """Rank of the event type in plain text order, by a digest-free rule: its place among the known types, sorted."""
    out = F.lit(len(EVENTS) + 1)
    for i, e in enumerate(sorted(EVENTS), 1):
        out = F.when(F.col("event_type") == e, i).otherwise(out)
    return out


def userday_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Event types of a user's day by (ts, event_id), halves; label: the day's sum of value is above the median of user-days."""
    e = table(spark, d, "events", "event_id", "ts", "user_id", "event_type", "value").withColumn("code", event_code())
    days = e.groupBy("user_id", F.to_date("ts").alias("day")).agg(in_order(["ts", "event_id"], "code").alias("seq"), F.sum(F.col("value").cast("decimal(18,6)")).alias("total"))
    days = checkpoint(days)
    rows = days.withColumn("label", (F.col("total").cast("double") > F.lit(median(days, "total"))).cast("int"))
    pid = F.col("user_id").cast("long") * 100000 + F.datediff("day", F.lit("1970-01-01").cast("date"))
    return halves(rows.select(pid.alias("pair_id"), "seq", "label")).select("pair_id", "left", "right", "label")


def day_pairs(spark: SparkSession, d: str) -> DataFrame:
    """A day's event types by parts of four hours: the most frequent one of each part, and the one of the greatest value; label: more purchases than signups. A pair a day, however many events."""
    e = table(spark, d, "events", "ts", "event_type", "value").withColumn("code", event_code())
    n = e.groupBy(F.to_date("ts").alias("day"), F.floor(F.hour("ts") / 4).alias("part"), "code").agg(F.count("*").alias("n"), F.coalesce(F.sum(F.col("value").cast("decimal(18,6)")), F.lit(0)).alias("total"))
    of = lambda k: F.coalesce(F.sum(F.when(F.col("code") == k, F.col("n"))), F.lit(0))
    first = lambda c: F.min_by("code", F.struct(-F.col(c), F.col("code")))
    parts = n.groupBy("day", "part").agg(first("n").alias("often"), first("total").alias("dear"), of(3).alias("bought"), of(4).alias("joined"))
    days = parts.groupBy("day").agg(in_order(["part"], "often").alias("left"), in_order(["part"], "dear").alias("right"), (F.sum("bought") > F.sum("joined")).cast("int").alias("label"))
    return days.select(F.datediff("day", F.lit("1970-01-01").cast("date")).cast("long").alias("pair_id"), "left", "right", "label")


def chat_turns(spark: SparkSession, d: str) -> DataFrame:
    """(pair_id, left, right, label) as token arrays: a user's turn and the next assistant turn (1), or another talk's reply (0)."""
    c = table(spark, d, "conversations", "conv_id", "turn", "role", "text").where("text is not null")
    u = c.where("role = 'user'").select("conv_id", "turn", F.col("text").alias("ask"))
    a = c.where("role = 'assistant'").select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("text").alias("reply"))
    met = u.join(a, ["conv_id", "turn"])
    return met.select((F.col("conv_id") * 1000 + F.col("turn")).alias("key"), T.tokens(F.col("ask")).alias("left"), T.tokens(F.col("reply")).alias("right"))


#: Rows that a bucket of rotated() holds, about.
BUCKET = 64


def rotated(rows: DataFrame, seed: int) -> DataFrame:
    """rows (key, left, right) with `right` of the next row by digest order in a digest bucket of about BUCKET rows: mismatched partners, no sort of all rows."""
    rows = checkpoint(rows)
    h = number(F.col("key"), seed)
    n = F.col("__h") % max(1, rows.count() // BUCKET)
    w = Window.partitionBy("__b").orderBy("__h", "key")
    full = Window.partitionBy("__b")
    out = rows.withColumn("__h", h).withColumn("__b", n)
    nxt = F.coalesce(F.lead("right").over(w), F.first("right").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    return out.withColumn("__n", F.count("*").over(full)).withColumn("right", nxt).where("__n > 1").drop("__h", "__b", "__n")


def head(tokens: str | Column, most: int | None) -> Column:
    """The first `most` tokens, or all."""
    return F.col(tokens) if most is None and isinstance(tokens, str) else tokens if most is None else F.slice(tokens, 1, most)


def chat_pairs(spark: SparkSession, d: str, max_tokens: int | None = None, seed: int = 7) -> DataFrame:
    """Token pairs of true replies (label 1) and rotated ones (0): whole turns, or the first max_tokens tokens of each side."""
    true = checkpoint(chat_turns(spark, d).select("key", head("left", max_tokens).alias("left"), head("right", max_tokens).alias("right")))
    return union(true.select((F.col("key") * 2 + 1).alias("pair_id"), "left", "right"), rotated(true, seed).select((F.col("key") * 2).alias("pair_id"), "left", "right"))


def first_tokens(docs: DataFrame, max_tokens: int | None = None, stems: bool = False) -> DataFrame:
    """(doc_id, lang, tokens, digest of the whole text): the first line's tokens without stop words of the document's language; stems: of English words."""
    t = T.tokens(T.first_line(F.col("text")))
    out = F.lit(None).cast("array<string>")
    for lang in T.LANGUAGES:
        out = F.when(F.col("lang") == lang, T.drop_stop(t, T.stop_words(lang))).otherwise(out)
    out = F.coalesce(out, t)
    out = F.when(F.col("lang") == "en", T.stem_tokens(out)).otherwise(out) if stems else out
    return docs.select("doc_id", "lang", head(out, max_tokens).alias("tokens"), F.md5(F.coalesce("text", F.lit("")).cast("binary")).alias("digest"))


def duplicates(docs: DataFrame, all_pairs: bool = False) -> DataFrame:
    """(doc_id, master) of the copies of equal `digest`: the least id of a group is the master of each other one.

    all_pairs adds pairs of two copies of one master; a group then costs its square, so it is meant for small groups.
    """
    low = docs.groupBy("digest").agg(F.min("doc_id").alias("master"), F.count("*").alias("n")).where("n > 1")
    out = docs.join(low, "digest").where("doc_id <> master").select("doc_id", "master")
    if all_pairs:
        c = docs.join(low, "digest").where("doc_id <> master").select("digest", "doc_id")
        out = out.unionAll(c.join(c.select("digest", F.col("doc_id").alias("master")), "digest").where("master < doc_id").select("doc_id", "master"))
    return out


def near_duplicates(docs: DataFrame, k: int = 3, percent: int = 50) -> DataFrame:
    """(doc_id, master) of documents (doc_id, text) whose k-token shingles are near an older one's, its least such id. Texts are taken whole."""
    return near.near_duplicates(docs.select("doc_id", T.tokens(F.col("text")).alias("t")), k, percent)


def mismatched(dups: DataFrame, seed: int = 11) -> DataFrame:
    """(doc_id, master): each copy with a master picked by digest that isn't its own.

    Masters get dense ranks by digest; a copy takes the rank of its own digest modulo their number, and the next one if
    that is its own master.
    """
    ranks = checkpoint(ranked(dups.select("master").distinct(), number(F.col("master"), seed), "master"))
    n = ranks.count()
    if n < 2:
        return dups.limit(0)
    mine = dups.join(ranks.withColumnRenamed("r", "own_r"), "master")
    pick = number(F.col("doc_id"), seed) % n
    pick = F.when(pick == F.col("own_r"), (pick + 1) % n).otherwise(pick)
    return mine.select("doc_id", pick.alias("r")).join(ranks, "r").select("doc_id", "master")


def union(true: DataFrame, false: DataFrame) -> DataFrame:
    """Positive and negative rows (pair_id, left, right) as one labelled table."""
    return true.withColumn("label", F.lit(1)).unionByName(false.withColumn("label", F.lit(0)))


def docs_pairs(spark: SparkSession, d: str, max_tokens: int | None = None, *, near: bool = False, stems: bool = False, seed: int = 11) -> DataFrame:
    """(pair_id, left, right, label) as token arrays: master and copy (1), another master and the copy (0)."""
    raw = table(spark, d, "documents", "doc_id", "text", "lang")
    docs = first_tokens(raw, max_tokens, stems)
    dups = near_duplicates(raw) if near else duplicates(docs)
    t = docs.select("doc_id", "tokens")

    def both(found: DataFrame, bit: int) -> DataFrame:
        out = found.join(t, "doc_id").join(t.select(F.col("doc_id").alias("master"), F.col("tokens").alias("left")), "master")
        return out.select((F.col("doc_id") * 2 + bit).alias("pair_id"), "left", F.col("tokens").alias("right"))

    return union(both(dups, 1), both(mismatched(dups, seed), 0))


def page_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Tag names against visible words of a whole page, each once, in order of their first places; direct; label: the page's lang attribute is en."""
    p = table(spark, d, "pages", "page_id", "html").where("html is not null")
    tags = F.regexp_extract_all("html", F.lit(r"<([a-zA-Z][a-zA-Z0-9]*)"), 1)
    words = T.tokens(F.regexp_replace("html", r"<[^>]*>", " "))
    label = F.rlike(F.col("html"), F.lit(r'lang="en')).cast("int")
    return p.select(F.col("page_id").alias("pair_id"), F.array_distinct(F.transform(tags, lambda x: F.lower(x))).alias("left"), F.array_distinct(words).alias("right"), label.alias("label"))


def bench_pairs(spark: SparkSession, d: str, max_tokens: int | None = None, k: int = 8, seed: int = 13) -> DataFrame:
    """A benchmark item's tokens against the first line of a document that contains the item (1), or of one picked by digest that doesn't (0).

    Containment goes by the item's first k words as a key, then the whole text is tested.
    """
    item = table(spark, d, "benchmark", "item_id", "text").select("item_id", F.col("text").alias("item"))
    docs = table(spark, d, "documents", "doc_id", "text").where("text is not null")
    docs = docs.withColumn("w", F.split("text", r"\s+"))  # a column of its own: a lambda would split the text for each word
    grams = F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - k + 1, F.lit(1))), lambda i: F.xxhash64(F.array_join(F.slice("w", i, k), " "))))
    keyed = docs.select("doc_id", "text", F.explode(grams).alias("g"))
    first = item.select("item_id", "item", F.xxhash64(F.array_join(F.slice(F.split("item", r"\s+"), 1, k), " ")).alias("g"))
    met = keyed.join(F.broadcast(first), "g").where(F.contains("text", F.col("item"))).select("item_id", "item", "doc_id", "text").distinct()
    t = lambda c: head(T.tokens(T.first_line(F.col(c))), max_tokens)
    true = checkpoint(met.select((F.col("item_id") * 10_000_000 + F.col("doc_id")).alias("key"), t("item").alias("left"), t("text").alias("right")))
    return union(true.select((F.col("key") * 2 + 1).alias("pair_id"), "left", "right"), rotated(true, seed).select((F.col("key") * 2).alias("pair_id"), "left", "right"))


def stats(pairs: DataFrame) -> DataFrame:
    """(label, pairs, events, mean_events, max_events) by class, and label -1 for all."""
    n = F.size("left") + F.size("right")
    per = pairs.withColumn("n", n)
    both = per.unionAll(per.withColumn("label", F.lit(-1)))
    size = both.groupBy("label").agg(F.count("*").alias("pairs"), F.avg("n").alias("mean_events"), F.max("n").alias("max_events"))
    kinds = both.select("label", F.explode(F.array_distinct(F.concat("left", "right"))).alias("e")).distinct().groupBy("label").agg(F.count("*").alias("events"))
    return size.join(kinds, "label", "left").select("label", "pairs", F.coalesce("events", F.lit(0)).alias("events"), "mean_events", "max_events")
