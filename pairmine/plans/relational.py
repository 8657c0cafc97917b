"""Relational operators around the methods: joins, grouping, windows, set operations, pivots, samples, functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..functions import score, sqlfuncs
from ..operators import mine, support
from ..sources import pairs
from ..sources.io import checkpoint, flat, table
from ..streaming import streams
from . import sql, workloads


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left with the `value` of the last right row of its key at or before its time: one sort of both tables' union, no range join.

    Of right rows of one time the one with the greatest value counts. A left row without any has NULL.
    """
    v = right.schema[value].dataType
    a = left.withColumn("__v", F.lit(None).cast(v)).withColumn("__o", F.lit(1))
    b = right.select(key, at, F.col(value).alias("__v")).withColumn("__o", F.lit(0))
    w = Window.partitionBy(key).orderBy(at, "__o", "__v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last("__v", ignorenulls=True).over(w))
    return out.where("__o = 1").drop("__v", "__o")


def interval(left: DataFrame, right: DataFrame, key: str, at: str, width: int) -> DataFrame:
    """Pairs of rows of a key whose times (seconds) are at most width apart, as a.*, b.*: time buckets of the width are an equi-key, and each left row asks three."""
    a = left.withColumn("__k", F.explode(F.array(*[F.floor(F.col(at) / width) + i for i in (-1, 0, 1)])))
    b = right.withColumn("__k", F.floor(F.col(at) / width))
    b = b.select(*[F.col(c).alias(f"b_{c}") for c in right.columns], F.col("__k").alias("b_k"))
    met = a.join(b, (a[key] == b[f"b_{key}"]) & (a["__k"] == b["b_k"]))
    return met.where(F.abs(F.col(at) - F.col(f"b_{at}")) <= width).drop("__k", "b_k")


@udtf(returnType="side: string, ev: int")
class Extensions:
    """The events behind two positions, as (side, ev) rows."""

    def eval(self, left: list, right: list, l: int, r: int):
        for side, seq, at in (("L", left, l), ("R", right, r)):
            for e in sorted(set(seq[at:])):
                yield side, e


def register(query: Callable) -> None:  # noqa: C901
    """Put the queries of this module into the catalogue."""
    ex = sql.EXAMPLE
    events = f"SELECT pair_id, label, unnest(list_concat(l, r)) AS ev FROM ({ex})"

    @query(f"SELECT coalesce(label, -1)::INT AS label, coalesce(ev, -1)::INT AS ev, count(DISTINCT pair_id) AS n FROM ({events}) GROUP BY ROLLUP (label, ev)")
    def rollup_support(spark: SparkSession, d: str) -> DataFrame:
        e = workloads.example(spark).select("pair_id", "label", F.explode(F.concat("left", "right")).alias("ev"))
        got = e.rollup("label", "ev").agg(F.countDistinct("pair_id").alias("n"))
        return got.select(F.coalesce("label", F.lit(-1)).alias("label"), F.coalesce("ev", F.lit(-1)).alias("ev"), "n")

    @query("SELECT o_orderstatus, o_orderpriority, count(*) AS n, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
    def cube_support(spark, d):
        o = table(spark, d, "orders", "o_orderstatus", "o_orderpriority", "o_custkey")
        return o.cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("customers"))

    @query("SELECT c_mktsegment, coalesce(n_regionkey, -1)::INT AS n_regionkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY GROUPING SETS ((c_mktsegment), (n_regionkey), ())")
    def grouping_sets_support(spark, d):
        table(spark, d, "customer", "c_mktsegment", "c_nationkey").createOrReplaceTempView("__customer")
        table(spark, d, "nation", "n_nationkey", "n_regionkey").createOrReplaceTempView("__nation")
        return spark.sql("SELECT c_mktsegment, CAST(coalesce(n_regionkey, -1) AS INT) AS n_regionkey, count(*) AS n FROM __customer JOIN __nation ON c_nationkey = n_nationkey GROUP BY GROUPING SETS ((c_mktsegment), (n_regionkey), ())")

    @query("""SELECT event_id, coalesce(last_purchase, -1) AS last_purchase FROM (SELECT a.event_id, max_by(b.event_id, (b.ts, b.event_id)) AS last_purchase FROM events a LEFT JOIN events b
        ON a.user_id = b.user_id AND b.event_type = 'purchase' AND b.ts <= a.ts WHERE a.event_type = 'error' GROUP BY 1)""")
    def asof_pairs(spark, d):
        e = table(spark, d, "events", "event_id", "ts", "user_id", "event_type")
        bought = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("last_purchase"))
        return asof(e.where("event_type = 'error'").select("event_id", "user_id", "ts"), bought, "user_id", "ts", "last_purchase").select("event_id", F.coalesce("last_purchase", F.lit(-1)).alias("last_purchase"))

    @query("""SELECT a.event_id AS event_id, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase'
        AND abs(epoch(a.ts)::BIGINT - epoch(b.ts)::BIGINT) <= 3600""")
    def interval_pairs(spark, d):
        e = table(spark, d, "events", "event_id", "ts", "user_id", "event_type").withColumn("t", F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000).cast("long"))  # to the nearest second, as the SQL's cast
        side = lambda k: e.where(F.col("event_type") == k).select("event_id", "user_id", "t")
        return interval(side("view"), side("purchase"), "user_id", "t", 3600).select("event_id", F.col("b_event_id").alias("other"))

    low, high = sql.grow_sql(sql.USERDAY, 60), sql.grow_sql(sql.USERDAY, 300)

    @query(f"SELECT 'both' AS part, pl, pr FROM (SELECT pl, pr FROM ({low}) INTERSECT SELECT pl, pr FROM ({high})) UNION ALL SELECT 'only low', pl, pr FROM (SELECT pl, pr FROM ({low}) EXCEPT SELECT pl, pr FROM ({high}))")
    def pattern_set_ops(spark, d):
        p = checkpoint(pairs.userday_pairs(spark, d))
        a, b = (checkpoint(flat(mine.all_frequent(p, n)).select("pl", "pr")) for n in (60, 300))
        return a.intersect(b).select(F.lit("both").alias("part"), "pl", "pr").unionAll(a.exceptAll(b).select(F.lit("only low").alias("part"), "pl", "pr"))

    @query(f"SELECT pl, pr, p AS positive, q AS negative FROM ({sql.grow_sql(ex, 4, 0.1)})")
    def pattern_pivot(spark, d):
        """Pattern by class, pivoted from one row an occurrence."""
        e = workloads.example(spark)
        hit = support.matches(e, checkpoint(mine.all_frequent(e, 4, 0.1)).select("pl", "pr"))
        got = hit.groupBy("pl", "pr").pivot("label", [1, 0]).count().na.fill(0)
        return flat(got.select("pl", "pr", F.col("1").alias("positive"), F.col("0").alias("negative")))

    @query(f"SELECT pl, pr, unnest(['p', 'q']) AS class, unnest([p, q]) AS n FROM ({sql.grow_sql(ex, 4, 0.1)})")
    def pattern_unpivot(spark, d):
        got = flat(mine.all_frequent(workloads.example(spark), 4, 0.1))
        return got.unpivot(["pl", "pr"], ["p", "q"], "class", "n")

    @query("""SELECT a, b, count(*) AS n FROM (SELECT event_type AS a, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events) WHERE b IS NOT NULL GROUP BY 1, 2""")
    def transitions(spark, d):
        w = Window.partitionBy("user_id").orderBy("ts", "event_id")
        e = table(spark, d, "events", "event_id", "ts", "user_id", "event_type")
        return e.select(F.col("event_type").alias("a"), F.lead("event_type").over(w).alias("b")).where("b is not null").groupBy("a", "b").agg(F.count("*").alias("n"))

    @query("""SELECT event_id, ntile(2) OVER (PARTITION BY user_id ORDER BY ts, event_id)::INT AS half, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id)::INT AS at,
        count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS recent FROM events""")
    def sequence_windows(spark, d):
        w = Window.partitionBy("user_id").orderBy("ts", "event_id")
        e = table(spark, d, "events", "event_id", "ts", "user_id")
        return e.select("event_id", F.ntile(2).over(w).alias("half"), F.row_number().over(w).alias("at"), F.count("*").over(w.rowsBetween(-4, 0)).alias("recent"))

    @query("""SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')
        AND NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')""")
    def semi_anti(spark, d):
        c, o = table(spark, d, "customer", "c_custkey"), table(spark, d, "orders", "o_custkey", "o_orderpriority", "o_orderstatus")
        urgent, open_ = o.where("o_orderpriority = '1-URGENT'"), o.where("o_orderstatus = 'P'")
        return c.join(urgent, c.c_custkey == urgent.o_custkey, "left_semi").join(open_, F.col("c_custkey") == open_.o_custkey, "left_anti")

    ud = sql.grow_sql(sql.USERDAY, 60)

    @query(f"SELECT pl, pr, sup, n_events, rank FROM (SELECT *, row_number() OVER (PARTITION BY n_events ORDER BY sup DESC, pl, pr)::INT AS rank FROM (SELECT pl, pr, sup, (length(pl) + length(pr) + 2)::INT // 2 AS n_events FROM ({ud}))) WHERE rank <= 3")
    def topk_by_size(spark, d):
        got = mine.top_k_by_size(mine.all_frequent(pairs.userday_pairs(spark, d), 60), 3, "sup")
        return flat(got.select("pl", "pr", "sup", "n_events", "rank"))

    @query(f"SELECT pair_id, label::INT AS label FROM ({sql.ORDERS}) WHERE {sql.number('pair_id', 3)} % 10 < CASE label WHEN 1 THEN 5 ELSE 2 END")
    def stratified_sample(spark, d):
        """A digest sample, half of the positive pairs and a fifth of the others."""
        p = pairs.orders_pairs(spark, d)
        return p.where(pairs.number(F.col("pair_id"), 3) % 10 < F.when(F.col("label") == 1, 5).otherwise(2)).select("pair_id", "label")

    @query(f"SELECT label::INT AS label, count(DISTINCT ev) AS events FROM (SELECT label, unnest(list_concat(l, r)) AS ev FROM ({sql.LINEITEM})) GROUP BY 1")
    def distinct_events(spark, d):
        """Distinct events by class, exact; their approximate count must agree as the alphabet is small."""
        e = pairs.lineitem_pairs(spark, d).select("label", F.explode(F.concat("left", "right")).alias("ev"))
        return e.groupBy("label").agg(F.countDistinct("ev").alias("events"), F.approx_count_distinct("ev").alias("about")).where("about = events").drop("about")

    @query(f"SELECT pair_id::BIGINT AS pair_id, (l::VARCHAR LIKE '%2%' AND r::VARCHAR LIKE '%5%') OR (r::VARCHAR LIKE '%2%' AND l::VARCHAR LIKE '%5%') AS hit, round({sql.GAIN}, 6) AS gain FROM ({ex}), (SELECT 5.0 AS p, 2.0 AS q, 5.0 AS pos, 4.0 AS neg)")
    def sql_functions(spark, d):
        """The functions by their SQL names."""
        sqlfuncs.register(spark)
        workloads.example(spark).createOrReplaceTempView("__pairs")
        return spark.sql("SELECT pair_id, pair_occurs(array(2), array(5), `left`, `right`) AS hit, round(info_gain(5D, 2D, 5D, 4D), 6) AS gain FROM __pairs")

    @query(f"""SELECT pair_id::BIGINT AS pair_id, 'L' AS side, unnest(list_distinct(l[2:])) AS ev FROM ({ex}) UNION ALL SELECT pair_id, 'R', unnest(list_distinct(r[3:])) FROM ({ex})""")
    def extension_udtf(spark, d):
        """Append events by a table function."""
        spark.udtf.register("extensions", Extensions)
        workloads.example(spark).createOrReplaceTempView("__pairs")
        return spark.sql("SELECT pair_id, side, ev FROM __pairs, LATERAL extensions(`left`, `right`, 1, 2)")

    @query("""SELECT event_id, (props->>'k')::INT AS k, strftime(ts, '%Y-%m-%d') AS day, dayofweek(ts)::INT + 1 AS dow, upper(event_type) AS kind, md5(event_type) AS digest,
        greatest(least(value, 100.0), 1.0) AS clipped FROM events""")
    def scalar_functions(spark, d):
        e = table(spark, d, "events", "event_id", "ts", "event_type", "value", "props")
        return e.select(
            "event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.to_date("ts").cast("string").alias("day"), F.dayofweek("ts").alias("dow"),
            F.upper("event_type").alias("kind"), F.md5(F.col("event_type").cast("binary")).alias("digest"), F.greatest(F.least("value", F.lit(100.0)), F.lit(1.0)).alias("clipped"),
        )

    @query(f"""SELECT pair_id::BIGINT AS pair_id, array_to_string(list_reverse(l), ',') AS backward, array_to_string(list_sort(list_distinct(l)), ',') AS alphabet, coalesce(list_position(r, 4), 0)::INT AS first_four,
        len(list_intersect(l, r))::INT AS common, list_has_any(l, r) AS overlap, list_aggregate(l, 'sum')::INT AS total FROM ({sql.ORDERS})""")
    def array_functions(spark, d):
        text = lambda c: F.array_join(c.cast("array<string>"), ",")
        return pairs.orders_pairs(spark, d).select(
            "pair_id", text(F.reverse("left")).alias("backward"), text(F.array_sort(F.array_distinct("left"))).alias("alphabet"), F.array_position("right", 4).cast("int").alias("first_four"),
            F.size(F.array_intersect("left", "right")).alias("common"), F.arrays_overlap("left", "right").alias("overlap"), F.aggregate("left", F.lit(0), lambda a, x: a + x).alias("total"),
        )

    @query("""SELECT user_id, count(DISTINCT event_type)::INT AS kinds, count(*) FILTER (event_type = 'view') AS views, sum(value) FILTER (event_type = 'purchase') > 100 AS spender, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS names FROM events GROUP BY 1""")
    def map_functions(spark, d):
        """A user's events as maps from type to count and value."""
        by = table(spark, d, "events", "user_id", "event_type", "value").groupBy("user_id", "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("v"))
        m = by.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("n"), F.map_from_entries(F.collect_list(F.struct("event_type", "v"))).alias("v"))
        return m.select("user_id", F.size("n").alias("kinds"), F.coalesce(F.try_element_at("n", F.lit("view")), F.lit(0)).alias("views"), (F.try_element_at("v", F.lit("purchase")) > 100).alias("spender"), F.array_join(F.array_sort(F.map_keys("n")), ",").alias("names"))

    @query(f"SELECT round(-p * log2(p) - (1 - p) * log2(1 - p), 6) AS entropy FROM (SELECT avg(label) AS p FROM ({sql.ORDERS}))")
    def class_entropy(spark, d):
        pos, neg = score.totals(pairs.orders_pairs(spark, d))
        return spark.range(1).select(F.round(score.entropy(pos, neg), 6).alias("entropy"))

    # ---- streaming, run to the end of what is there

    watched = [([1], [4]), ([1, 5], [4]), ([1], [4, 4]), ([5], [1]), ([3, 5], [5, 1])]

    @query(f"{sql.matches_sql(sql.USERDAY, watched)} SELECT pl, pr, sum(label)::BIGINT AS p, count(*) AS sup FROM hit GROUP BY 1, 2")
    def stream_support(spark, d):
        """Running supports of fixed patterns over a stream of pairs; some begin alike."""
        return flat(streams.support_to_end(checkpoint(pairs.userday_pairs(spark, d)), watched))

    @query(f"{sql.matches_sql(sql.USERDAY, watched)} SELECT x.pair_id, count(pl)::INT AS hits FROM x LEFT JOIN hit USING (pair_id) GROUP BY 1")
    def stream_flags(spark, d):
        """Each pair of a stream with the number of watched patterns that it has."""
        return streams.flagged_to_end(checkpoint(pairs.userday_pairs(spark, d)), watched).select("pair_id", "hits")

    @query("SELECT DISTINCT event_id FROM (SELECT event_id FROM events UNION ALL SELECT event_id FROM events WHERE event_id % 3 = 0)")
    def stream_distinct(spark, d):
        """Events of which every third arrives twice: each id once."""
        e = table(spark, d, "events", "event_id", "ts").withColumn("ts", F.col("ts").cast("timestamp"))
        twice = e.withColumn("batch", F.lit(0)).unionAll(e.where("event_id % 3 = 0").withColumn("batch", F.lit(0)))
        return streams.distinct_to_end(checkpoint(twice), "batch", "400 days").select("event_id")

    @query("SELECT event_id FROM events WHERE ts >= (SELECT max(ts) FROM events) - INTERVAL '2 days'")
    def stream_late(spark, d):
        """Of three batches, the newest events, the last one again, then all: what is late by more than the watermark's delay is dropped, what came already too."""
        e = table(spark, d, "events", "event_id", "ts").withColumn("ts", F.col("ts").cast("timestamp"))
        last = e.agg(F.max("ts").alias("last"))
        new = e.join(F.broadcast(last)).where("ts >= last - interval 2 days").drop("last").withColumn("batch", F.lit(0))
        again = e.join(F.broadcast(last)).where("ts = last").drop("last").withColumn("batch", F.lit(1))
        return streams.distinct_to_end(checkpoint(new.unionAll(again).unionAll(e.withColumn("batch", F.lit(2)))), "batch", "2 days").select("event_id")

    @query(sql.grow_sql(sql.USERDAY, 150, 0.0001, closed=True))
    def stream_remined(spark, d):
        """Closed patterns mined anew when the second half of a table has arrived."""
        return flat(streams.remined(checkpoint(pairs.userday_pairs(spark, d)), 150, 0.0001))

    code = "CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 WHEN 'signup' THEN 4 ELSE 5 END"

    @query(f"""SELECT user_id, begins, string_agg({code}::VARCHAR, ',' ORDER BY ts, event_id) AS seq FROM (SELECT *, unnest([time_bucket(INTERVAL '1 day', ts), time_bucket(INTERVAL '1 day', ts) - INTERVAL '1 day']) AS begins FROM events) GROUP BY 1, 2""")
    def stream_sliding(spark, d):
        """Sequences of two days that begin each day."""
        return streams.windows_to_end(spark, d, "2 days", "1 day").select("user_id", F.col("begins").cast("timestamp_ntz").alias("begins"), "seq")

    @query("""SELECT user_id, time_bucket(INTERVAL '1 day', ts) AS begins, string_agg(CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 WHEN 'signup' THEN 4 ELSE 5 END::VARCHAR, ',' ORDER BY ts, event_id) AS seq
        FROM events GROUP BY 1, 2""")
    def stream_windows(spark, d):
        """Sequences of tumbling days from a stream of events."""
        return streams.windows_to_end(spark, d, "1 day").select("user_id", F.col("begins").cast("timestamp_ntz").alias("begins"), "seq")

    @query(f"""SELECT user_id, min(ts) AS begins, string_agg({code}::VARCHAR, ',' ORDER BY ts, event_id) AS seq FROM (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
        SELECT *, (coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL '6 hours', true))::INT AS opens FROM events)) GROUP BY user_id, s""")
    def stream_sessions(spark, d):
        """Sequences of sessions, apart by six hours without an event."""
        return streams.sessions_to_end(spark, d, "6 hours").select("user_id", F.col("begins").cast("timestamp_ntz").alias("begins"), "seq")

    @query(f"""WITH RECURSIVE e AS (SELECT user_id, {code} AS c, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS i FROM events),
    walk AS (SELECT user_id, 0::BIGINT AS i, 0 AS place, 0 AS times FROM e GROUP BY 1
        UNION ALL SELECT w.user_id, e.i, CASE WHEN e.c = [5, 1, 3][w.place + 1] THEN (w.place + 1) % 3 ELSE w.place END, CASE WHEN w.place = 2 AND e.c = 3 THEN w.times + 1 ELSE w.times END FROM walk w JOIN e ON e.user_id = w.user_id AND e.i = w.i + 1)
    SELECT user_id, max_by(place, i)::INT AS position, max_by(times, i)::INT AS times FROM walk GROUP BY 1""")
    def stream_resume(spark, d):
        """How far each user has come in a sequence of event types: state kept by user over the stream."""
        return streams.resume_to_end(spark, d, [5, 1, 3])
