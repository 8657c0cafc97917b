"""All queries of the miner and, where SQL can say it, what DuckDB should answer."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import canonical, occurrence, score
from ..operators import closure, features, metrics, mine, project, support, traverse
from ..sources import encode, pairs, synth
from ..sources.io import checkpoint, flat, table
from . import relational, sql, workloads

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(answer: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if answer is not None:
            ORACLES[f.__name__] = answer
        return f

    return put


def pair_text(df: DataFrame) -> DataFrame:
    """Pairs in the compared form."""
    text = lambda c: F.array_join(F.col(c).cast("array<string>"), ",")
    return df.select("pair_id", text("left").alias("lseq"), text("right").alias("rseq"), "label")


# ---- the worked example, and its runs on a table: a day's event types, a pair a day

#: Least support on the days, as a share.
DAY_SHARE = 0.2


def _days_sql(*options, by: str = "grow", **more) -> str:
    make, ctes = (sql.grow_sql, "raw") if by == "grow" else (sql.enumerate_sql, "pairs")
    return make(sql.DAYS, f"(SELECT ceil({DAY_SHARE} * count(*)) FROM {ctes})", *options, **more)


def _days(spark: SparkSession, d: str) -> DataFrame:
    return checkpoint(pairs.day_pairs(spark, d))


GIVEN = [([1], [4]), ([1, 2, 4], [5, 3, 4, 4, 5]), ([2], [5]), ([6], [6])]


@query(sql.enumerate_sql(sql.EXAMPLE, 4))
def ex_frequent(spark, d):
    return flat(mine.all_frequent(workloads.example(spark), 4))


@query(_days_sql(0.1))
def ex_discriminative(spark, d):
    return flat(mine.all_frequent(_days(spark, d), DAY_SHARE, 0.1))


@query(_days_sql(0.1, by="enumerate", closed=True))
def ex_closed(spark, d):
    return flat(mine.closed(_days(spark, d), DAY_SHARE, 0.1))


@query(_days_sql(closed=True))
def ex_closed_any_gain(spark, d):
    return flat(mine.closed(_days(spark, d), DAY_SHARE))


@query(_days_sql(0.1, by="enumerate", closed=True))
def ex_closed_levels(spark, d):
    """Every level distributed, no subtree in a task."""
    return flat(mine.closed(_days(spark, d), DAY_SHARE, 0.1, local_rows=0))


@query(sql.grow_sql(sql.EXAMPLE, 4))
def ex_frequent_from_scratch(spark, d):
    """Ablation: each level projected anew, the bound off."""
    return flat(mine.all_frequent(workloads.example(spark), 4, local_rows=0, use_projection=False, use_bound=False))


@query(_days_sql(direct=True))
def ex_direct(spark, d):
    return flat(mine.all_frequent(_days(spark, d), DAY_SHARE, orientation="direct"))


@query(_days_sql(0.1, direct=True, closed=True))
def ex_direct_closed(spark, d):
    return flat(mine.closed(_days(spark, d), DAY_SHARE, 0.1, orientation="direct"))


@query(_days_sql())
def ex_baseline(spark, d):
    return flat(mine.baseline(_days(spark, d), DAY_SHARE))


@query(_days_sql(0.1))
def ex_baseline_cross(spark, d):
    return flat(mine.baseline(_days(spark, d), DAY_SHARE, 0.1, strategy="cross"))


@query(sql.enumerate_sql(sql.EXAMPLE, 4, 0.1, closed=True))
def ex_post_hoc_closed(spark, d):
    """Closed patterns by comparing all mined ones, after the run."""
    return flat(closure.filter_closed(checkpoint(mine.all_frequent(workloads.example(spark), 4))).where(support.discriminative(0.1)))


def _given(spark: SparkSession, patterns: list) -> DataFrame:
    return spark.createDataFrame(patterns, "pl array<int>, pr array<int>")


@query(f"{sql.matches_sql(sql.EXAMPLE, GIVEN)} SELECT g.pl, g.pr, coalesce(sum(label), 0)::BIGINT AS p, (count(label) - coalesce(sum(label), 0))::BIGINT AS q, count(label) AS sup FROM g LEFT JOIN hit USING (pl, pr) GROUP BY 1, 2")
def ex_support_given(spark, d):
    return flat(support.count(workloads.example(spark), _given(spark, GIVEN)))


def _projection_sql() -> str:
    text = lambda seq, pat: f"array_to_string({seq}[{sql.embedding(pat, seq)[-1]} + 1:], ',')"
    end = lambda seq, pat: sql.embedding(pat, seq)[-1]
    one = lambda x, seq, pat, other, more: f"CASE WHEN ({end(seq, pat)} + {end(other, more)}) IS NOT NULL THEN {x} END"
    l, r = [1, 4], [3, 4]
    return f"""SELECT pair_id::BIGINT AS pair_id, '1,4' AS pl, '3,4' AS pr, {one(text('l', l), 'l', l, 'r', r)} AS first_left, {one(text('r', r), 'l', l, 'r', r)} AS first_right,
{one(text('r', l), 'r', l, 'l', r)} AS second_left, {one(text('l', r), 'r', l, 'l', r)} AS second_right, {one(end('l', l) + ' + 1', 'l', l, 'r', r)}::INT AS first_idx_l, {one(end('r', r) + ' + 1', 'l', l, 'r', r)}::INT AS first_idx_r
FROM ({sql.EXAMPLE}) WHERE pair_id = 1"""


@query(_projection_sql())
def ex_projection(spark, d):
    """Both suffix couples of the first pair; the mirrored match is dead."""
    ex = workloads.example(spark).where("pair_id = 1")
    out = project.suffixes(project.project(ex, _given(spark, [([1, 4], [3, 4])])))
    text = lambda c: F.array_join(F.col(c).cast("array<string>"), ",").alias(c)
    return out.select("pair_id", *map(text, ("pl", "pr", "first_left", "first_right", "second_left", "second_right")), "first_idx_l", "first_idx_r")


# The pair and the pattern of the printed gap example.
GAP_PAIR, GAP_PATTERN = ([1, 2, 2, 2, 3, 2, 3, 4], [1, 3, 2, 2, 3, 4, 24]), ([2, 3], [24])


def _gap_rows(spark: SparkSession, tight: bool) -> DataFrame:
    one = spark.createDataFrame([(*GAP_PATTERN, *GAP_PAIR)], "pl array<int>, pr array<int>, left array<int>, right array<int>")
    got = one.select(F.explode(closure.gaps(tight)("pl", "pr", "left", "right")).alias("g"))
    return got.groupBy("g.slot").agg(F.array_join(F.array_sort(F.collect_list("g.ev")).cast("array<string>"), ",").alias("events"))


def _gap_sql(tight: bool) -> str:
    gaps = sql.gap_lists(GAP_PATTERN[0], "l", tight) + sql.gap_lists(GAP_PATTERN[1], "r", tight)
    rows = " UNION ALL ".join(f"SELECT {i + 1} AS slot, array_to_string(list_sort({g}), ',') AS events FROM t" for i, g in enumerate(gaps))
    return f"WITH t AS (SELECT {GAP_PAIR[0]} AS l, {GAP_PAIR[1]} AS r) {rows}"


@query(_gap_sql(False))
def ex_gaps_loose(spark, d):
    return _gap_rows(spark, False)


@query(_gap_sql(True))
def ex_gaps_tight(spark, d):
    return _gap_rows(spark, True)


@query(f"SELECT '1' AS pl, '4' AS pr, * FROM ({sql.forward(sql.EXAMPLE, [1], [4])})")
def ex_forward(spark, d):
    return flat(closure.forward_events(project.project(workloads.example(spark), _given(spark, [([1], [4])]))))


#: Patterns that few days have, so that their gaps share events.
RARE = [([1, 1], [1, 4, 3]), ([1, 1], [3, 5, 1]), ([1, 2], [5, 4, 2]), ([1, 3], [2, 1, 4])]


@query(" UNION ALL ".join(f"SELECT '{','.join(map(str, a))}' AS pl, '{','.join(map(str, b))}' AS pr, * FROM ({sql.shared_gaps(sql.DAYS, a, b, False)})" for a, b in RARE))
def ex_backward(spark, d):
    return flat(closure.backward_events(project.project(_days(spark, d), _given(spark, RARE))))


DEAD = [([1], [5, 3, 5]), ([2, 4, 4], [5]), ([4], [4]), ([1, 4], [5, 4])]


@query(" UNION ALL ".join(f"SELECT DISTINCT '{','.join(map(str, a))}' AS pl, '{','.join(map(str, b))}' AS pr FROM ({sql.shared_gaps(sql.EXAMPLE, a, b, True)})" for a, b in DEAD))
def ex_hopeless(spark, d):
    """Which of these patterns have no closed descendant."""
    return flat(closure.hopeless(project.project(workloads.example(spark), _given(spark, DEAD))))


@query(sql.enumerate_sql(sql.EXAMPLE, 4, closed=True))
def ex_is_closed(spark, d):
    """The closedness check as an operator of its own, over the projections of all frequent patterns."""
    ex = workloads.example(spark)
    freq = checkpoint(mine.all_frequent(ex, 4))
    return flat(checkpoint(closure.is_closed(checkpoint(project.project(ex, freq)))).join(freq, ["pl", "pr"]))


@query(f"""WITH f AS ({sql.grow_sql(sql.USERDAY, 30)}), m AS (SELECT *, '%' || replace('|' || replace(pl, ',', '||') || '|', '||', '|%|') || '%' AS a, '%' || replace('|' || replace(pr, ',', '||') || '|', '||', '|%|') || '%' AS b,
'|' || replace(pl, ',', '||') || '|' AS l, '|' || replace(pr, ',', '||') || '|' AS r FROM f)
SELECT count(*) AS nested, count(*) FILTER (s.p <> g.p OR s.gain <> g.gain) AS unlike FROM m s JOIN m g ON s.sup = g.sup AND length(g.l) + length(g.r) > length(s.l) + length(s.r) AND ((g.l LIKE s.a AND g.r LIKE s.b) OR (g.r LIKE s.a AND g.l LIKE s.b))""")
def userday_equal_support(spark, d):
    """Patterns of equal support of which one contains the other have equal gain: pairs of such, and those that don't (none)."""
    f = checkpoint(mine.all_frequent(pairs.userday_pairs(spark, d), 30))
    return closure.equal_support(f).agg(F.count("*").alias("nested"), F.coalesce(F.sum(F.col("unlike").cast("int")), F.lit(0)).cast("long").alias("unlike"))


FROM_TO = [1, 5]


@query(f"""SELECT pair_id, {sql.embedding(FROM_TO, 'l')[1]}::INT AS first_a, {sql.embedding(FROM_TO, 'l')[2]}::INT AS first_b, len(l) + 1 - list_position(list_reverse(l[1:len(l) - list_position(list_reverse(l), 5)]), 1) - list_position(list_reverse(l), 5) AS last_a,
(len(l) - list_position(list_reverse(l), 5))::INT AS last_b FROM ({sql.USERDAY}) WHERE {sql.embedding(FROM_TO, 'l')[2]} IS NOT NULL""")
def userday_embeddings(spark, d):
    """Leftmost ends and rightmost places (from 0) of click, then view in the left half of a day."""
    p = pairs.userday_pairs(spark, d)
    pat = F.array(*map(F.lit, FROM_TO))
    first, last = occurrence.leftmost(pat, F.col("left")), occurrence.rightmost(pat, F.col("left"))
    return p.where(occurrence.is_subseq(pat, F.col("left"))).select("pair_id", first[0].alias("first_a"), first[1].alias("first_b"), (last[0] + 1).cast("long").alias("last_a"), last[1].cast("int").alias("last_b"))


@query(f"WITH f AS ({sql.grow_sql(sql.EXAMPLE, 5)}) SELECT a.pl, a.pr, count(*) AS alike FROM f a JOIN (SELECT pl, pr FROM f UNION ALL SELECT pr, pl FROM f) b ON (a.pl = b.pl AND a.pr = b.pr) OR (a.pl = b.pr AND a.pr = b.pl) GROUP BY 1, 2")
def ex_isomorphic(spark, d):
    """Each frequent pattern meets itself and its mirror, and no other."""
    f = checkpoint(mine.all_frequent(workloads.example(spark), 5).select("pl", "pr"))
    other = f.unionAll(f.select(F.col("pr").alias("pl"), F.col("pl").alias("pr"))).select(F.col("pl").alias("bl"), F.col("pr").alias("br"))
    key = canonical.canonicalise(F.col("pl"), F.col("pr"))
    met = f.withColumn("k", key).join(other.withColumn("k2", canonical.canonicalise(F.col("bl"), F.col("br"))), F.col("k") == F.col("k2"))
    met = met.where(canonical.same_pattern(F.col("pl"), F.col("pr"), F.col("bl"), F.col("br")))
    return flat(met.groupBy("pl", "pr").agg(F.count("*").alias("alike")))


@query(f"SELECT 'canonical' AS scheme, count(*) AS visits, count(*) AS patterns FROM ({sql.grow_sql(sql.EXAMPLE, 4)})")
def ex_scheme_visits(spark, d):
    """Every canonical pattern is visited once."""
    got = traverse.visit_counts(workloads.example(spark), 4, "canonical")
    return spark.createDataFrame([("canonical", sum(v for _, v, _ in got), sum(n for _, _, n in got))], "scheme string, visits long, patterns long")


REPEATED = f"SELECT row_number() OVER () AS pair_id, l, r, label FROM (SELECT * FROM ({sql.EXAMPLE}) UNION ALL SELECT * FROM ({sql.EXAMPLE}) WHERE pair_id IN (1, 8))"


def _repeated(spark: SparkSession) -> DataFrame:
    """The worked example with two of its rows twice, under the ids that they had, and one id for all others."""
    ex = workloads.example(spark)
    return ex.unionAll(ex.where("pair_id in (1, 8)")).withColumn("pair_id", F.when(F.col("pair_id") < 3, F.col("pair_id")).otherwise(3))


@query(sql.grow_sql(REPEATED, 5))
def ex_repeated_rows(spark, d):
    """A pair table is a multi-set: rows are counted, whatever their ids."""
    return flat(mine.all_frequent(_repeated(spark), 5))


@query(sql.grow_sql(REPEATED, 5))
def ex_repeated_baseline(spark, d):
    return flat(mine.baseline(_repeated(spark), 5))


@query(sql.grow_sql(sql.USERDAY, 100, 0.0001, closed=True))
def userday_closed_levels(spark, d):
    """Every level distributed, on a table."""
    return flat(mine.closed(pairs.userday_pairs(spark, d), 100, 0.0001, local_rows=0))


@query(sql.grow_sql(sql.LINEITEM, 300))
def lineitem_levels(spark, d):
    return flat(mine.all_frequent(pairs.lineitem_pairs(spark, d), 300, local_rows=0))


@query(f"SELECT 'visited' AS counter, count(*) AS n FROM ({sql.grow_sql(sql.USERDAY, 30)})")
def userday_counters(spark, d):
    """Patterns that a run of all frequent ones visits: each once."""
    rows: list[dict] = []
    mine.all_frequent(pairs.userday_pairs(spark, d), 30, counters=rows).count()
    done = sum(r["visited"] for r in rows if "visited" in r) + sum(r["patterns"] - r["local"] for r in rows if "patterns" in r)
    return spark.createDataFrame([("visited", done)], "counter string, n long")


def _schemes_sql() -> str:
    """Levels by walking the schemes: ordered and canonical visit a pattern once, basic once for each interleaving of its sides."""
    one = sql.grow_sql(sql.EXAMPLE, 5)
    size = "(length(pl) - length(replace(pl, ',', '')) + length(pr) - length(replace(pr, ',', '')) + 2)::INT"
    ways = "(factorial((nl + nr - 2)::INT) / factorial((nl - 1)::INT) / factorial((nr - 1)::INT))::BIGINT"
    both = "SELECT pl, pr FROM f UNION SELECT pr, pl FROM f"
    sized = "SELECT *, length(pl) - length(replace(pl, ',', '')) + 1 AS nl, length(pr) - length(replace(pr, ',', '')) + 1 AS nr FROM b"
    return f"""WITH f AS ({one}), b AS ({both}), z AS ({sized})
SELECT 'canonical' AS scheme, {size} AS events, count(*) AS visits, count(*) AS patterns FROM f GROUP BY 2
UNION ALL SELECT 'ordered', (nl + nr)::INT, count(*), count(*) FROM z GROUP BY 2
UNION ALL SELECT 'basic', (nl + nr)::INT, sum({ways})::BIGINT, count(*) FROM z GROUP BY 2"""


@query(_schemes_sql())
def ex_scheme_levels(spark, d):
    """(scheme, events, visits, patterns): basic visits patterns again and again, ordered once, canonical about half of them."""
    rows = [(s, *x) for s in ("basic", "ordered", "canonical") for x in traverse.visit_counts(workloads.example(spark), 5, s)]
    return spark.createDataFrame(rows, "scheme string, events int, visits long, patterns long")


# ---- scores

GRID = "SELECT p::DOUBLE AS p, q::DOUBLE AS q, 20::DOUBLE AS pos, 13::DOUBLE AS neg FROM range(0, 21) a(p), range(0, 14) b(q)"


def _grid(spark: SparkSession) -> DataFrame:
    return spark.range(21 * 14).select((F.col("id") / 14).cast("int").cast("double").alias("p"), (F.col("id") % 14).cast("double").alias("q"))


@query(f"SELECT p, q, round({sql.GAIN}, 6) AS gain FROM ({GRID})")
def gain_grid(spark, d):
    return _grid(spark).select("p", "q", F.round(score.gain(F.col("p"), F.col("q"), 20, 13), 6).alias("gain"))


@query(f"SELECT p0 AS p, q0 AS q, round(max(gain), 6) AS bound FROM (SELECT *, {sql.GAIN} AS gain FROM (SELECT p AS p0, q AS q0, unnest([p, 0]) AS p, unnest([0, q]) AS q, pos, neg FROM ({GRID}))) GROUP BY ALL")
def gain_bound_grid(spark, d):
    return _grid(spark).select("p", "q", F.round(score.gain_bound(F.col("p"), F.col("q"), 20, 13), 6).alias("bound"))


LINES = "SELECT *, max(p) OVER () AS pos, max(q) OVER () AS neg FROM (SELECT DISTINCT l_quantity::DOUBLE AS p, l_linenumber::DOUBLE AS q FROM lineitem)"


@query(f"SELECT p0 AS p, q0 AS q, max(gain) >= 0.05 AS keep FROM (SELECT *, {sql.GAIN} AS gain FROM (SELECT p AS p0, q AS q0, unnest([p, 0]) AS p, unnest([0, q]) AS q, pos, neg FROM ({LINES}))) GROUP BY ALL")
def cutoff_grid(spark, d):
    """The two integer comparisons that stand for the bound, on the quantities and numbers of order lines; the greatest ones are the classes' sizes."""
    grid = checkpoint(table(spark, d, "lineitem", "l_quantity", "l_linenumber").select(F.col("l_quantity").cast("double").alias("p"), F.col("l_linenumber").cast("double").alias("q")).distinct())
    a, b = score.bound_cutoffs(*map(int, grid.agg(F.max("p"), F.max("q")).first()), 0.05)
    return grid.select("p", "q", ((F.col("p") >= a) | (F.col("q") >= b)).alias("keep"))


@query(f"SELECT p, q, sign(p / pos - q / neg)::INT AS dp, sign(q / neg - p / pos)::INT AS dq FROM ({GRID})")
def gain_slopes(spark, d):
    s = score.gain_slope(F.col("p"), F.col("q"), 20, 13)
    return _grid(spark).select("p", "q", s["dp"].alias("dp"), s["dq"].alias("dq"))


@query(f"""{sql.matches_sql(sql.EXAMPLE, GIVEN)}, n AS (SELECT g.pl, g.pr, coalesce(sum(label), 0)::DOUBLE AS p, (count(label) - coalesce(sum(label), 0))::DOUBLE AS q, 5.0::DOUBLE AS pos, 4.0::DOUBLE AS neg FROM g LEFT JOIN hit USING (pl, pr) GROUP BY 1, 2)
SELECT pl, pr, round({sql.GAIN}, 6) AS gain FROM n""")
def gain_aggregate(spark, d):
    """The gain of given patterns as one aggregate over the pairs."""
    met = workloads.example(spark).join(F.broadcast(_given(spark, GIVEN)))  # a handful of patterns
    hit = occurrence.occurs(F.col("pl"), F.col("pr"), F.col("left"), F.col("right"))
    return flat(met.groupBy("pl", "pr").agg(score.gain_agg(hit, F.col("label")).alias("gain")))


# ---- pair tables and mining on them


@query(sql.flat_pairs(sql.ORDERS))
def orders_pairs(spark, d):
    return pair_text(pairs.orders_pairs(spark, d))


@query(sql.grow_sql(sql.ORDERS, 400))
def orders_frequent(spark, d):
    return flat(mine.all_frequent(pairs.orders_pairs(spark, d), 400))


@query(sql.grow_sql(sql.ORDERS, 400, 0.0001, closed=True))
def orders_closed(spark, d):
    return flat(mine.closed(pairs.orders_pairs(spark, d), 400, 0.0001))


@query(f"SELECT * FROM ({sql.grow_sql(sql.ORDERS, 400)}) ORDER BY gain DESC, sup DESC, pl, pr LIMIT 10")
def orders_topk(spark, d):
    return mine.top_k(flat(mine.all_frequent(pairs.orders_pairs(spark, d), 400)), 10)


@query(sql.flat_pairs(sql.ORDERS_DIRECT))
def orders_direct_pairs(spark, d):
    return pair_text(pairs.orders_direct(spark, d))


@query(sql.grow_sql(sql.ORDERS_DIRECT, 700, direct=True))
def orders_direct(spark, d):
    return flat(mine.all_frequent(pairs.orders_direct(spark, d), 700, orientation="direct"))


@query(sql.flat_pairs(sql.LINEITEM))
def lineitem_pairs(spark, d):
    return pair_text(pairs.lineitem_pairs(spark, d))


@query(sql.grow_sql(sql.LINEITEM, 300))
def lineitem_frequent(spark, d):
    return flat(mine.all_frequent(pairs.lineitem_pairs(spark, d), 300))


@query(sql.grow_sql(sql.LINEITEM, 300, 0.0001, closed=True))
def lineitem_closed(spark, d):
    return flat(mine.closed(pairs.lineitem_pairs(spark, d), 300, 0.0001))


@query(sql.flat_pairs(sql.USERDAY))
def userday_pairs(spark, d):
    return pair_text(pairs.userday_pairs(spark, d))


@query(sql.grow_sql(sql.USERDAY, 30))
def userday_frequent(spark, d):
    return flat(mine.all_frequent(pairs.userday_pairs(spark, d), 30))


@query(sql.grow_sql(sql.USERDAY, 30, 0.0001, closed=True))
def userday_closed(spark, d):
    return flat(mine.closed(pairs.userday_pairs(spark, d), 30, 0.0001))


@query(sql.grow_sql(sql.USERDAY, 30))
def userday_baseline(spark, d):
    return flat(mine.baseline(pairs.userday_pairs(spark, d), 30))


@query(sql.grow_sql(sql.USERDAY, 1).replace("HAVING count(*) >= 1)", "HAVING count(*) >= (SELECT ceil(0.05 * count(*)) FROM raw))"))
def userday_share(spark, d):
    """The least support as a share of the pairs."""
    return flat(mine.all_frequent(pairs.userday_pairs(spark, d), 0.05))


SINGLE = f"""WITH raw AS ({sql.USERDAY}), s AS (SELECT pair_id, 0 AS side, l AS s FROM raw UNION ALL SELECT pair_id, 1, r FROM raw),
sub AS (SELECT DISTINCT pair_id, side, list_filter(s, lambda x, i: (m >> (i - 1)::INT) & 1 = 1) AS pat FROM (SELECT *, unnest(range(1, 1 << len(s))) AS m FROM s WHERE len(s) > 0))
SELECT array_to_string(pat, ',') AS pat, count(*) AS sup FROM sub GROUP BY 1 HAVING count(*) >= 30"""


def _sides(p: DataFrame) -> DataFrame:
    one = lambda c, s: p.select((F.col("pair_id") * 2 + s).alias("sid"), F.col(c).alias("seq"))
    return one("left", 0).unionAll(one("right", 1))


@query(SINGLE)
def userday_single(spark, d):
    return mine.single(_sides(pairs.userday_pairs(spark, d)), 30).select(F.array_join(F.col("pat").cast("array<string>"), ",").alias("pat"), "sup")


@query(SINGLE)
def userday_prefixspan(spark, d):
    """The same by Spark's own miner of single sequences."""
    return mine.single(_sides(pairs.userday_pairs(spark, d)), 30, engine="prefixspan").select(F.array_join(F.col("pat").cast("array<string>"), ",").alias("pat"), "sup")


# ---- synthetic workloads

SYN = {"first": 600, "pnum": 6, "psize": 8, "pinst": 30}


@query(sql.flat_pairs(sql.synth_base(600)))
def synth_base(spark, d):
    return pair_text(synth.base(pairs.order_sequences(spark, d, "p_brand"), 1, 600))


@query(f"SELECT j, cls, array_to_string(pl, ',') AS pl, array_to_string(pr, ',') AS pr FROM ({sql.synth_patterns(6, 8, 25)})")
def synth_patterns(spark, d):
    return flat(synth.patterns(spark, 6, 8, 25))


@query(sql.flat_pairs(sql.synth(**SYN)))
def synth_inject(spark, d):
    return pair_text(workloads.synthetic(spark, d, **SYN))


@query(sql.grow_sql(sql.synth(**SYN), 20, 0.0001))
def synth_frequent(spark, d):
    return flat(mine.all_frequent(workloads.synthetic(spark, d, **SYN), 20, 0.0001))


@query(sql.grow_sql(sql.synth(**SYN), 20, 0.0001, closed=True))
def synth_closed(spark, d):
    return flat(mine.closed(workloads.synthetic(spark, d, **SYN), 20, 0.0001))


@query(sql.grow_sql(sql.synth(**SYN), 20, 0.0001))
def synth_baseline(spark, d):
    return flat(mine.baseline(workloads.synthetic(spark, d, **SYN), 20, 0.0001))


def _sweep(spark: SparkSession, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame([(r["value"], r["variant"], r["patterns"]) for r in rows], "value double, variant string, patterns long")


def _counted(freqs: dict[float, tuple[str, int]]) -> str:
    parts = [
        f"SELECT {float(v)}::DOUBLE AS value, '{name}' AS variant, count(*) AS patterns FROM ({sql.grow_sql(p, ms, 0.0001, closed=name == 'closed')})"
        for v, (p, ms) in freqs.items()
        for name in ("all", "closed")
    ]
    return " UNION ALL ".join(f"SELECT * FROM ({x})" for x in parts)


@query(_counted({v: (sql.synth(**SYN), v) for v in (20, 25, 30)}))
def synth_sweep_minsup(spark, d):
    t = workloads.synthetic(spark, d, **SYN)
    return _sweep(spark, workloads.sweep(spark, {v: t for v in (20, 25, 30)}, {v: v for v in (20, 25, 30)}, 0.0001))


@query(_counted({v: (sql.synth(**SYN | {"first": v}), 24) for v in (300, 600)}))
def synth_sweep_d(spark, d):
    return _sweep(spark, workloads.sweep(spark, {v: workloads.synthetic(spark, d, **SYN | {"first": v}) for v in (300, 600)}, {300: 24, 600: 24}, 0.0001))


@query(_counted({v: (sql.synth(**SYN | {"pnum": v}), 24) for v in (4, 8)}))
def synth_sweep_pnum(spark, d):
    return _sweep(spark, workloads.sweep(spark, {v: workloads.synthetic(spark, d, **SYN | {"pnum": v}) for v in (4, 8)}, {4: 24, 8: 24}, 0.0001))


@query(_counted({v: (sql.synth(**SYN | {"psize": v}), 24) for v in (6, 8)}))
def synth_sweep_psize(spark, d):
    return _sweep(spark, workloads.sweep(spark, {v: workloads.synthetic(spark, d, **SYN | {"psize": v}) for v in (6, 8)}, {6: 24, 8: 24}, 0.0001))


@query()
def synth_generate(spark, d):
    """The generator that needs no table: 2,000 sequences."""
    out = synth.generate(spark, 2000)
    return out.select("key", F.array_join(F.col("seq").cast("array<string>"), ",").alias("seq"))


@query()
def synth_generated_closed(spark, d):
    """The experiments' table at 10,000 pairs: generated sequences with 10 patterns of up to 30 events in 100 hosts each."""
    return flat(mine.closed(checkpoint(workloads.generated(spark, 10_000, pnum=10, psize=30)), 60, 0.0001))


# ---- documents, conversations


@query()
def docs_tokens(spark, d):
    """First lines without stop words, English words as their stems."""
    t = pairs.first_tokens(table(spark, d, "documents", "doc_id", "text", "lang"), stems=True)
    return t.select("doc_id", F.array_join("tokens", " ").alias("tokens"))


@query("""SELECT doc_id, array_to_string(regexp_extract_all(lower(split_part(coalesce(text, ''), chr(10), 1)), '[\\p{L}0-9]+'), ' ') AS tokens FROM documents""")
def docs_raw_tokens(spark, d):
    from ..functions import text as T

    t = T.tokens(T.first_line(F.col("text")))
    return table(spark, d, "documents", "doc_id", "text").select("doc_id", F.array_join(t, " ").alias("tokens"))


@query("""SELECT doc_id, master FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS master FROM (SELECT doc_id, coalesce(text, '') AS text FROM documents)) WHERE doc_id <> master""")
def docs_duplicates(spark, d):
    docs = table(spark, d, "documents", "doc_id", "text").select("doc_id", F.md5(F.coalesce("text", F.lit("")).cast("binary")).alias("digest"))
    return pairs.duplicates(docs)


DUP = "SELECT doc_id, master FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS master FROM (SELECT doc_id, coalesce(text, '') AS text FROM documents)) WHERE doc_id <> master"


@query(f"""WITH dups AS ({DUP}), m AS (SELECT master, row_number() OVER (ORDER BY {sql.number('master', 11)}, master) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT master FROM dups)),
pick AS (SELECT doc_id, CASE WHEN {sql.number('doc_id', 11)} % n = r THEN ({sql.number('doc_id', 11)} % n + 1) % n ELSE {sql.number('doc_id', 11)} % n END AS k FROM dups JOIN m USING (master) WHERE n > 1)
SELECT doc_id, master FROM pick JOIN m ON r = k""")
def docs_mismatched(spark, d):
    return pairs.mismatched(checkpoint(docs_duplicates(spark, d)))


@query("""WITH t AS (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}0-9]+') AS t FROM documents),
s AS (SELECT doc_id, list_distinct(list_transform(range(1, len(t) - 1), lambda i: t[i] || ' ' || t[i + 1] || ' ' || t[i + 2])) AS s FROM t WHERE len(t) >= 3),
one AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM s), rare AS (SELECT x FROM one GROUP BY x HAVING count(*) >= 2), o AS (SELECT one.* FROM one JOIN rare USING (x)),
met AS (SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS k FROM o a JOIN o b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY 1, 2)
SELECT b AS doc_id, min(a) AS master FROM met WHERE k >= 0.5 * (na + nb - k) GROUP BY 1""")
def docs_near_pairs(spark, d):
    return pairs.near_duplicates(table(spark, d, "documents", "doc_id", "text"))


def _docs_sql() -> str:
    """Token pairs of the whole first lines of copies and mismatched masters, stop words kept, as order-preserving codes."""
    return f"""WITH dups AS ({DUP}), m AS (SELECT master, row_number() OVER (ORDER BY {sql.number('master', 11)}, master) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT master FROM dups)),
pick AS (SELECT doc_id, CASE WHEN {sql.number('doc_id', 11)} % n = r THEN ({sql.number('doc_id', 11)} % n + 1) % n ELSE {sql.number('doc_id', 11)} % n END AS k FROM dups JOIN m USING (master) WHERE n > 1),
both_ AS (SELECT doc_id, master, 1 AS label FROM dups UNION ALL SELECT doc_id, master, 0 FROM pick JOIN m ON r = k),
t AS (SELECT doc_id, regexp_extract_all(lower(split_part(coalesce(text, ''), chr(10), 1)), '[\\p{{L}}0-9]+') AS t FROM documents),
raw AS (SELECT doc_id * 2 + label AS pair_id, b.t AS l, a.t AS r, label FROM both_ JOIN t a USING (doc_id) JOIN t b ON b.doc_id = master),
dict AS (SELECT tok, row_number() OVER (ORDER BY encode(tok)) AS code FROM (SELECT DISTINCT unnest(list_concat(l, r)) AS tok FROM raw)),
dm AS (SELECT map_from_entries(list((tok, code))) AS m FROM dict)
SELECT pair_id, list_transform(l, lambda x: m[x]) AS l, list_transform(r, lambda x: m[x]) AS r, label FROM raw, dm"""


def _docs_sides(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, bool]:
    """(pair_id, l, r, label) with the documents that a pair's sides are; (line, doc_id, tokens) of these documents' first lines; whether their doc_id are keys.

    A copy has its master's text, so only masters are taken apart. Where a doc_id repeats, its rows may differ: then copies are sides themselves.
    """
    from ..functions import text as T

    raw = table(spark, d, "documents", "doc_id", "text")
    digests = checkpoint(raw.select("doc_id", F.md5(F.coalesce("text", F.lit("")).cast("binary")).alias("digest")))
    dups = checkpoint(pairs.duplicates(digests))
    masters = dups.select(F.col("master").alias("doc_id")).distinct()
    n, m = dups.agg(F.count("*"), F.count_distinct("master")).first()
    sent = lambda ids: F.broadcast(ids) if n + m <= mine.BROADCAST else ids
    key = digests.join(sent(dups.select("doc_id").unionAll(masters)), "doc_id").count() == n + m
    own = F.col("master" if key else "doc_id")
    other = pairs.mismatched(dups).withColumnRenamed("master", "l")
    other = other.join(dups, "doc_id") if key else other
    side = lambda rows, left, bit: rows.select((F.col("doc_id") * 2 + bit).alias("pair_id"), F.col(left).alias("l"), own.alias("r"))
    found = checkpoint(pairs.union(side(dups, "master", 1), side(other, "l", 0)))
    sides = masters if key else masters.unionAll(dups.select("doc_id")).distinct()
    lines = raw.join(sent(sides), "doc_id", "left_semi").select(F.monotonically_increasing_id().alias("line"), "doc_id", T.tokens(T.first_line(F.col("text"))).alias("tokens"))
    return found, checkpoint(lines), key


def _docs_met(found: DataFrame, lines: DataFrame, of: str, left: str = "left", right: str = "right") -> DataFrame:
    """found with column `of` of its sides' lines."""
    side = lambda c, out: lines.select(F.col("doc_id").alias(c), F.col(of).alias(out))
    return found.join(side("l", left), "l").join(side("r", right), "r").select("pair_id", left, right, "label")


def _docs_plain(spark: SparkSession, d: str) -> DataFrame:
    """As the query's SQL has it: whole first lines, stop words kept."""
    found, lines, _ = _docs_sides(spark, d)
    return checkpoint(_docs_met(found, lines, "tokens"))


def _docs_codes(lines: DataFrame, found: DataFrame | None = None, least: int = 1) -> DataFrame:
    """(doc_id, codes) of lines; a pair's tokens are its lines', so the codes are those of the pairs' dictionary. With found, tokens that occur less often than `least`, a line as often as pairs have it, are left out; their codes stay taken."""
    if found is None:
        used = encode.fit(lines, "tokens")
    else:
        n = found.select(F.explode(F.array_distinct(F.array("l", "r"))).alias("doc_id")).groupBy("doc_id").agg(F.count("*").alias("n"))
        used = encode.fit(lines.join(n, "doc_id"), "tokens", weight="n").where(F.col("freq") >= least)
    met = lines.select("line", F.posexplode("tokens").alias("at", "token")).join(used.select("token", "code"), "token")
    seqs = met.groupBy("line").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "code"))), lambda x: x["code"]).alias("codes"))
    return lines.select("line", "doc_id").join(seqs, "line", "left").select("doc_id", F.coalesce("codes", F.array().cast("array<int>")).alias("codes"))


@query(sql.flat_pairs(_docs_sql()))
def docs_pairs(spark, d):
    found, lines, _ = _docs_sides(spark, d)
    text = F.array_join(F.col("codes").cast("array<string>"), ",").alias("seq")  # once a line, not once a pair
    return _docs_met(found, checkpoint(_docs_codes(lines).select("doc_id", text)), "seq", "lseq", "rseq")


@query(f"""WITH p AS ({_docs_sql()}) SELECT label, count(*) AS pairs, len(list_distinct(flatten(list(list_concat(l, r))))) AS events, round(avg(len(l) + len(r)), 6) AS mean_events, max(len(l) + len(r))::INT AS max_events FROM (SELECT * FROM p UNION ALL SELECT pair_id, l, r, -1 FROM p) GROUP BY 1""")
def docs_stats(spark, d):
    return pairs.stats(checkpoint(workloads.coded(_docs_plain(spark, d))[0])).select("label", "pairs", "events", F.round("mean_events", 6).alias("mean_events"), "max_events")


@query(f"""WITH t AS (SELECT doc_id, array_to_string(regexp_extract_all(lower(split_part(coalesce(text, ''), chr(10), 1)), '[\\p{{L}}0-9]+'), ' ') AS t FROM documents) SELECT a.doc_id * 2 + 1 AS pair_id, b.t AS master_line, a.t AS copy_line FROM ({DUP}) JOIN t a USING (doc_id) JOIN t b ON b.doc_id = master""")
def docs_rendered(spark, d):
    """The coded pairs of copies as text again."""
    coded, dictionary = workloads.coded(_docs_plain(spark, d))
    text = encode.inverse(coded.where("label = 1"), dictionary, "left", "right")
    return text.select("pair_id", F.array_join("left", " ").alias("master_line"), F.array_join("right", " ").alias("copy_line"))


@query(f"""WITH x AS (SELECT unnest(list_concat(l, r)) AS code FROM ({_docs_sql()})) SELECT code::INT AS code, count(*) AS freq FROM x GROUP BY 1""")
def docs_dictionary(spark, d):
    return encode.fit(_docs_plain(spark, d), "left", "right").select("code", "freq")


#: Share of the copies' pairs, and pairs at least: whole lines have too many patterns below for all of them to be listed.
SHARE, PAIRS = 0.12, 18


def _docs_shared(closed: bool) -> str:
    return sql.grow_sql(_docs_sql(), f"(SELECT greatest({PAIRS}, ceil({SHARE} * count(*))) FROM raw)", 0.0001 if closed else 0, closed=closed)


def _docs_coded(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    """Coded pairs and their least support. No pattern, and no gap that its pairs share, has a token that is in fewer pairs: rarer ones are left out before pairs are made."""
    found, lines, key = _docs_sides(spark, d)
    if not key:
        coded = checkpoint(_docs_met(found, checkpoint(_docs_codes(lines)), "codes"))
        return coded, max(PAIRS, mine.threshold(coded, SHARE))
    least = max(PAIRS, mine.threshold(found, SHARE))
    return _docs_met(found, checkpoint(_docs_codes(lines, found, least)), "codes"), least


@query(_docs_shared(False))
def docs_frequent(spark, d):
    return flat(mine.all_frequent(*_docs_coded(spark, d)))


@query(_docs_shared(True))
def docs_closed(spark, d):
    return flat(mine.closed(*_docs_coded(spark, d), 0.0001))


@query()
def docs_closed_lines(spark, d):
    """Copies over whole first lines without stop words, down to support 2: closed patterns only, as all frequent ones are too many."""
    return flat(mine.closed(workloads.documents(spark, d, stems=True), 2, 0.0001))


@query()
def docs_near_closed(spark, d):
    return flat(mine.closed(workloads.documents(spark, d, near=True, stems=True), 4, 0.0001))


CHAT = f"""WITH u AS (SELECT u.conv_id * 1000 + u.turn AS key, regexp_extract_all(lower(u.text), '[\\p{{L}}0-9]+') AS l, regexp_extract_all(lower(a.text), '[\\p{{L}}0-9]+') AS r
  FROM conversations u JOIN conversations a ON a.conv_id = u.conv_id AND a.turn = u.turn + 1 AND a.role = 'assistant' AND a.text IS NOT NULL WHERE u.role = 'user' AND u.text IS NOT NULL),
rot AS (SELECT key, l, coalesce(lead(r) OVER w, first_value(r) OVER w) AS r, count(*) OVER (PARTITION BY {sql.number('key', 7)} % greatest(1, (SELECT count(*) FROM u) // 64)) AS n FROM u WINDOW w AS (PARTITION BY {sql.number('key', 7)} % greatest(1, (SELECT count(*) FROM u) // 64) ORDER BY {sql.number('key', 7)}, key)),
raw AS (SELECT key * 2 + 1 AS pair_id, l, r, 1 AS label FROM u UNION ALL SELECT key * 2, l, r, 0 FROM rot WHERE n > 1),
dict AS (SELECT tok, row_number() OVER (ORDER BY encode(tok)) AS code FROM (SELECT DISTINCT unnest(list_concat(l, r)) AS tok FROM raw)),
dm AS (SELECT map_from_entries(list((tok, code))) AS m FROM dict)
SELECT pair_id, list_transform(l, lambda x: m[x]) AS l, list_transform(r, lambda x: m[x]) AS r, label FROM raw, dm"""


@query(sql.flat_pairs(CHAT))
def chat_pairs(spark, d):
    return pair_text(workloads.chat(spark, d))


@query(sql.grow_sql(CHAT, "(SELECT ceil(0.4 * count(*)) FROM raw)"))
def chat_frequent(spark, d):
    return flat(mine.all_frequent(workloads.chat(spark, d), 0.4))


@query(sql.grow_sql(CHAT, "(SELECT ceil(0.4 * count(*)) FROM raw)", 0.0001, closed=True))
def chat_closed(spark, d):
    return flat(mine.closed(workloads.chat(spark, d), 0.4, 0.0001))


@query()
def chat_closed_low(spark, d):
    """Down to a quarter of the pairs."""
    return flat(mine.closed(workloads.chat(spark, d, least=0.25), 0.25, 0.0001))


@query()
def page_patterns(spark, d):
    """Tags against words of whole pages, directed."""
    return flat(mine.closed(workloads.coded(checkpoint(pairs.page_pairs(spark, d)))[0], 0.7, orientation="direct"))


@query()
def bench_patterns(spark, d):
    return flat(mine.closed(workloads.coded(checkpoint(pairs.bench_pairs(spark, d)))[0], 4, 0.0001))


# ---- classification

FOLD = f"SELECT pair_id, label, ((row_number() OVER (PARTITION BY label ORDER BY {sql.number('pair_id', 5)}, pair_id) - 1) % 10)::INT AS fold FROM"


@query(f"{FOLD} ({_docs_sql()})")
def folds(spark, d):
    return features.folds(_docs_plain(spark, d), 10)


@query(f"SELECT pair_id, unnest(list_distinct(list_concat(l, r)))::VARCHAR AS feature FROM ({_docs_sql()})")
def token_features(spark, d):
    return features.tokens(workloads.coded(_docs_plain(spark, d))[0])


MINED = sql.enumerate_sql(sql.EXAMPLE, 4, 0.1, closed=True)
MATCH = f"""WITH m AS ({MINED}), c AS (SELECT *, '%' || replace('|' || replace(pl, ',', '||') || '|', '||', '|%|') || '%' AS a, '%' || replace('|' || replace(pr, ',', '||') || '|', '||', '|%|') || '%' AS b FROM m),
x AS (SELECT pair_id, label, '|' || array_to_string(l, '||') || '|' AS l, '|' || array_to_string(r, '||') || '|' AS r FROM ({sql.EXAMPLE})),
hit AS (SELECT * FROM x JOIN c ON (l LIKE a AND r LIKE b) OR (l LIKE b AND r LIKE a))"""


@query(f"{MATCH} SELECT pair_id::BIGINT AS pair_id, pl || '|' || pr AS feature FROM hit")
def pattern_features(spark, d):
    ex = workloads.example(spark)
    return features.patterns(ex, checkpoint(mine.closed(ex, 4, 0.1)))


@query(f"{MATCH} SELECT pair_id::BIGINT AS pair_id, x.label::INT AS label, round(coalesce(sum(gain * sign(p / 5.0 - q / 4.0)), 0), 4) AS score FROM x LEFT JOIN hit USING (pair_id) GROUP BY 1, 2")
def rule_score(spark, d):
    ex = workloads.example(spark)
    out = features.rule_score(ex, checkpoint(mine.closed(ex, 4, 0.1)), 5, 4)
    return out.select("pair_id", "label", F.round("score", 4).alias("score"))


SCORED = "SELECT (doc_id % 7) / 7.0::DOUBLE AS score, quality AS label FROM labels WHERE quality IS NOT NULL"


def _scored(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "labels", "doc_id", "quality").where("quality is not null").select((F.col("doc_id") % 7 / F.lit(7.0)).alias("score"), F.col("quality").alias("label"))


@query(f"""SELECT round(score, 6) AS score, round(sum(tp) OVER w / sum(tp) OVER (), 6) AS tpr, round(sum(fp) OVER w / sum(fp) OVER (), 6) AS fpr FROM (SELECT score, sum(label) AS tp, sum(1 - label) AS fp FROM ({SCORED}) GROUP BY 1) WINDOW w AS (ORDER BY score DESC)""")
def roc_points(spark, d):
    return metrics.roc(_scored(spark, d)).select(*[F.round(c, 6).alias(c) for c in ("score", "tpr", "fpr")])


@query(f"""SELECT round(sum(CASE WHEN a.score > b.score THEN 1.0 WHEN a.score = b.score THEN 0.5 ELSE 0 END) / count(*), 6) AS auc FROM ({SCORED}) a, ({SCORED}) b WHERE a.label = 1 AND b.label = 0""")
def auc(spark, d):
    return metrics.auc(_scored(spark, d)).select(F.round("auc", 6).alias("auc"))


@query(f"SELECT round(avg(((score >= 0.5)::INT = label)::INT), 6) AS accuracy FROM ({SCORED})")
def accuracy(spark, d):
    return metrics.accuracy(_scored(spark, d)).select(F.round("accuracy", 6).alias("accuracy"))


@query()
def svm_cv(spark, d):
    """(features, accuracy, auc) of single tokens, patterns and both, as means over ten stratified folds, over whole first lines."""
    got = features.cross_validate(workloads.documents(spark, d, stems=True), max_iter=15)
    return spark.createDataFrame([(r["features"], r["accuracy"], r["auc"]) for r in got], "features string, accuracy double, auc double")


relational.register(query)
