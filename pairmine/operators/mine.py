"""Mining runs: all frequent patterns, closed ones, and the baseline that recombines single sequences.

A run starts level by level over the whole cluster. A pattern whose supporting pairs are few enough for a task goes there
with its pairs, and its whole subtree is mined in place; the others stay distributed for another level. The driver sees a
few numbers a level.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import score
from ..functions.occurrence import next_pos, occurs, suffix
from ..sources.io import checkpoint, clean
from . import closure, project, support, traverse
from .bits import DENSE, subtree
from .grid import grid
from .local import Settings, TooMany

#: What a task of subtrees returns: kind 0 a result; 1 a supporting pair of a pattern that it hands back; 2 its counters.
TASK = "kind int, pl array<int>, pr array<int>, p long, q long, gain double, phase string, label int, left array<int>, right array<int>, counters array<long>, w int"
COUNTERS = ("visited", "work", "cut_support", "cut_bound", "cut_tight")
#: A pattern with at most so many supporting pairs is mined in one task, and with more where the least support is a good share of the pairs; a task takes about BATCH rows of such patterns.
LOCAL_ROWS, DENSE_ROWS, BATCH = 50_000, 250_000, 40_000
#: Where all patterns of few events are asked for, so that there are so few base patterns, one may have so many pairs: they are mined as grids.
GRID_ROOTS, GRID_ROWS = 64, 1_000_000
#: A task hands its unfinished patterns back, to be dealt to all tasks anew, after it has visited so many supporting pairs.
WORK = 3_000_000
#: Rows that a task returns at once.
CHUNK = 20_000
#: Children up to this many are broadcast to the frontier's rows.
BROADCAST = 200_000


def threshold(pairs: DataFrame, min_sup: float) -> int:
    """min_sup as a count; below 1 it is a share of the pairs."""
    return max(1, math.ceil(min_sup * pairs.count() - 1e-9)) if 0 < min_sup < 1 else int(min_sup)


#: A small table is spread over more tasks as long as each has so many pairs.
SPREAD = 500


def spread(pairs: DataFrame, n: int) -> DataFrame:
    """pairs, of which there are n, over as many partitions as the session deals by, or as they fill; a pair of long sequences makes much of little input."""
    parts = min(int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions")), math.ceil(n / SPREAD))
    return checkpoint(pairs.repartition(parts)) if pairs.rdd.getNumPartitions() < parts else pairs


def alike(pairs: DataFrame) -> DataFrame:
    """Equal pairs as one row: label counts the positive ones, w all of them. A pattern is in all of them or in none."""
    return pairs.groupBy("left", "right").agg(F.min("pair_id").alias("pair_id"), F.sum("label").cast("int").alias("label"), F.count("*").cast("int").alias("w"))


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of each pid, from rows sorted by it."""
    held: list[pa.RecordBatch] = []
    last = None
    for b in batches:
        pid = b.column("pid").to_numpy()
        cuts = (pid[1:] != pid[:-1]).nonzero()[0] + 1
        for x, y in zip([0, *cuts.tolist()], [*cuts.tolist(), len(pid)]):
            if x == y:
                continue
            if held and pid[x] != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(x, y - x))
            last = pid[x]
    if held:
        yield pa.Table.from_batches(held)


def _lists(column: pa.ChunkedArray, events: dict[int, int]) -> Iterator[list[int]]:
    """The arrays of a column as lists that share one object an event."""
    for c in column.chunks:
        ends = c.offsets.to_numpy()
        codes = [events.setdefault(e, e) for e in c.values[ends[0] : ends[-1]].to_pylist()]
        for x, y in zip((ends[:-1] - ends[0]).tolist(), (ends[1:] - ends[0]).tolist()):
            yield codes[x:y]


def _subtrees(batches: Iterator[pa.RecordBatch], settings: Settings, budget: float) -> Iterator[pa.RecordBatch]:
    """TASK rows of the subtrees of (pid, pl, pr, phase, label, left, right), sorted by pid. All subtrees of a task share its budget."""
    schema = pa.schema([("kind", pa.int32()), ("pl", pa.list_(pa.int32())), ("pr", pa.list_(pa.int32())), ("p", pa.int64()), ("q", pa.int64()), ("gain", pa.float64()), ("phase", pa.string()), ("label", pa.int32()), ("left", pa.list_(pa.int32())), ("right", pa.list_(pa.int32())), ("counters", pa.list_(pa.int64())), ("w", pa.int32())])
    none = [None] * len(schema)
    out: list[list] = []
    spent, counters, events = 0, [0] * len(COUNTERS), {}

    def flushed() -> pa.RecordBatch:
        batch = pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(schema)], schema=schema)
        out.clear()
        return batch

    for t in _groups(batches):
        pl, pr = tuple(t.column("pl")[0].as_py()), tuple(t.column("pr")[0].as_py())
        cells = grid(t, settings, pl, pr)
        if cells is not None:
            for b in cells.mine(pl, pr, t.column("phase")[0].as_py() == "R", budget - spent):
                kind = pa.array(np.zeros(b.num_rows, np.int32))
                yield pa.RecordBatch.from_arrays([kind, *b.columns, *[pa.nulls(b.num_rows, f.type) for f in list(schema)[6:]]], schema=schema)
            for a, b, here, right_open in cells.unfinished:
                fixed = {"kind": 1, "pl": list(a), "pr": list(b), "phase": "R" if right_open else "L"}
                for x in t.select(["label", "left", "right", "w"]).take(pa.array(here)).combine_chunks().to_batches():
                    n, own = x.num_rows, dict(zip(x.schema.names, x.columns))
                    of = {c: pa.array([v], schema.field(c).type).take(pa.array(np.zeros(n, np.int64))) for c, v in fixed.items()} | own
                    yield pa.RecordBatch.from_arrays([of[f.name].cast(f.type) if f.name in of else pa.nulls(n, f.type) for f in schema], schema=schema)
            spent += cells.work
            counters = [n + getattr(cells, c) for n, c in zip(counters, COUNTERS)]
            continue
        pairs = list(zip(_lists(t.column("left"), events), _lists(t.column("right"), events), t.column("label").to_pylist(), t.column("w").to_pylist()))
        tree = subtree(pairs, settings)
        for x in tree.mine(pl, pr, t.column("phase")[0].as_py() == "R", budget - spent):
            out.append([0, *x, *none[6:]])
            if len(out) >= CHUNK:
                yield flushed()
        for a, b, rows, right_open in tree.unfinished:
            for i, *_ in rows:
                left, right, y, w = tree.pairs[i]
                out.append([1, a, b, None, None, None, "R" if right_open else "L", y, left, right, None, w])
                if len(out) >= CHUNK:
                    yield flushed()
        spent += tree.work
        counters = [n + getattr(tree, c) for n, c in zip(counters, COUNTERS)]
    out.append([2, *none[1:10], counters, None])
    yield flushed()


def mine_subtrees(rows: DataFrame, patterns: DataFrame, settings: Settings, counters: list[dict] | None = None, budget: float = WORK, copies: float = 1) -> DataFrame:
    """(pl, pr, p, q, gain) of all results of the subtrees of patterns (pid, pl, pr, phase, sup) from their projection rows (pid, label, left, right, and w if a row stands for w pairs, copies of them on average).

    A pattern's rows go to one task, several patterns a task. A task that has spent its budget hands back the patterns it
    hasn't visited, each with its supporting pairs, and the next round deals them to all tasks; so a subtree however deep
    is never the work of one task alone.
    """
    spark = rows.sparkSession
    found = None
    up = patterns.select("pid", "pl", "pr", "phase")
    few = patterns.count()
    rows = rows if "w" in rows.columns else rows.withColumn("w", F.lit(1))
    whole = rows.select("pid", "label", "left", "right", "w").join(F.broadcast(up) if few <= BROADCAST else up, "pid")
    total = (patterns.agg(F.sum("sup")).first()[0] or 0) / copies
    while few:
        buckets = max(1, math.ceil(total / BATCH), min(few, int(spark.conf.get("spark.sql.shuffle.partitions"))))
        dealt = whole.repartition(buckets, "pid").sortWithinPartitions("pid")
        out = checkpoint(dealt.mapInArrow(partial(_subtrees, settings=settings, budget=budget), TASK))
        if counters is not None:
            sums = out.where("kind = 2").agg(*[F.coalesce(F.sum(F.col("counters")[i]), F.lit(0)).alias(c) for i, c in enumerate(COUNTERS)]).first()
            counters.append({"subtrees": few, **sums.asDict()})
        now = out.where("kind = 0").select("pl", "pr", "p", "q", "gain")
        found = now if found is None else found.unionAll(now)
        whole = out.where("kind = 1").select(traverse.pattern_id().alias("pid"), "pl", "pr", "phase", "label", "left", "right", "w")
        left = whole.groupBy("pid").agg(F.count("*").alias("n")).agg(F.count("*"), F.sum("n")).first()
        few, total = left[0], left[1] or 0
    return found if found is not None else spark.createDataFrame([], "pl array<int>, pr array<int>, p long, q long, gain double")


def mine(
    pairs: DataFrame,
    min_sup: float,
    min_disc: float = 0.0,
    *,
    closed: bool = False,
    orientation: str = "either",
    scheme: str | None = None,
    use_bound: bool = True,
    use_tight_prune: bool = True,
    use_projection: bool = True,
    local_rows: int | None = None,
    max_len: int | None = None,
    max_patterns: int | None = None,
    counters: list[dict] | None = None,
) -> DataFrame:
    """(pl, pr, p, q, sup, gain) of the patterns with sup >= min_sup and gain >= min_disc, and closed ones only if asked.

    orientation "direct" matches left with left only; the two sides then differ and no mirror is left out. min_disc 0
    ignores the gain. The switches change the work, not the result. local_rows 0 keeps every level distributed. max_len
    asks for patterns of so many events at most, and leaves all larger ones out; max_patterns raises TooMany. counters
    gets a row a level and a row a round of subtrees. Rows are counted, so pair_id may repeat; a null label is an error.
    """
    pairs = checkpoint(clean(pairs))  # counted, reduced and grouped: made once
    scheme = scheme or ("canonical" if orientation == "either" else "ordered")
    min_sup = threshold(pairs, min_sup)
    pos, neg = score.totals(pairs)
    settings = Settings(min_sup, min_disc, pos, neg, closed, orientation, scheme, use_bound, use_tight_prune, max_len, max_patterns)
    keep: Column = support.frequent(min_sup)
    if use_bound:
        keep = keep & support.may_discriminate(pos, neg, min_disc)
    pairs = checkpoint(alike(traverse.reduce_pairs(pairs.select("pair_id", "left", "right", "label"), min_sup)))
    kinds = pairs.count()
    copies = max(1.0, (pos + neg) / max(1, kinds))  # rows are what the work goes by
    pairs = spread(pairs, kinds)
    pats = checkpoint(traverse.base(pairs, keep, scheme, orientation))
    n = traverse.distinct_ids(pats)
    if local_rows is None:
        local_rows = GRID_ROWS if n <= GRID_ROOTS and not closed else DENSE_ROWS if pos + neg <= DENSE * min_sup else LOCAL_ROWS
    rows = traverse.base_rows(pairs, pats, scheme, orientation, n <= BROADCAST)
    out: list[DataFrame] = []
    size = 2
    while n and (max_len is None or size <= max_len):
        small = pats.where(F.col("sup") <= local_rows * copies)
        n_small = small.count() if local_rows else 0
        if counters is not None:
            counters.append({"events": size, "patterns": n, "local": n_small, "rows": int(pats.agg(F.sum("sup")).first()[0]), "cut_tight": 0})
        if n_small == n:
            out.append(mine_subtrees(rows, pats, settings, counters, copies=copies))
            break
        rows = checkpoint(rows)
        if n_small:
            out.append(mine_subtrees(rows.join(F.broadcast(small.select("pid")) if n_small <= BROADCAST else small.select("pid"), "pid", "left_semi"), small, settings, counters, copies=copies))
            pats = checkpoint(pats.where(F.col("sup") > local_rows * copies))
            n = pats.count()
        keys = pats.select("pid")
        rows = rows.join(F.broadcast(keys) if n <= BROADCAST else keys, "pid", "left_semi")
        full = rows.join(F.broadcast(pats.select("pid", "pl", "pr")) if n <= BROADCAST else pats.select("pid", "pl", "pr"), "pid")
        if closed and use_tight_prune:
            bad = checkpoint(closure.hopeless(full, orientation))
            pats = checkpoint(pats.join(bad, ["pl", "pr"], "left_anti"))
            if counters is not None:
                counters[-1]["cut_tight"] = n - pats.count()
            n = pats.count()
            keys = pats.select("pid")
            full = full.join(F.broadcast(keys) if n <= BROADCAST else keys, "pid", "left_semi")
            rows = full.drop("pl", "pr")
        counts = checkpoint(project.append_counts(rows))
        done = support.scored(pats, pos, neg).where(support.discriminative(min_disc))
        if closed:
            open_ = counts.join(pats.select("pid", F.col("sup").alias("all")), "pid").where(F.col("sup") == F.col("all")).select("pid").distinct()
            done = checkpoint(done.join(open_, "pid", "left_anti"))
            some = full.join(done.select("pid"), "pid", "left_semi")
            done = done.join(closure.backward_events(some, False, orientation).select("pl", "pr").distinct(), ["pl", "pr"], "left_anti")
        out.append(checkpoint(done.select("pl", "pr", "p", "q", "gain")))
        kids = checkpoint(traverse.expand(counts, pats, keep, scheme, orientation))
        kids = kids.dropDuplicates(["pl", "pr"]) if scheme == "basic" else kids
        pats = checkpoint(kids.drop("parent", "side", "ev"))
        n = traverse.distinct_ids(pats)
        if use_projection:
            rows = traverse.kid_rows(rows, kids, n)
        else:
            rows = project.project(pairs, pats, orientation, n <= BROADCAST)
            rows = rows.select(traverse.pattern_id().alias("pid"), "pair_id", "label", "left", "right", "w", "o0", "o1")
        size += 1
    if not out:
        return pairs.sparkSession.createDataFrame([], "pl array<int>, pr array<int>, p long, q long, sup long, gain double")
    result = out[0]
    for more in out[1:]:
        result = result.unionByName(more)
    if scheme == "basic":
        result = result.dropDuplicates(["pl", "pr"])
    result = result.select("pl", "pr", "p", "q", (F.col("p") + F.col("q")).alias("sup"), "gain")
    if max_patterns is not None:
        result = checkpoint(result)
        if result.limit(max_patterns + 1).count() > max_patterns:
            raise TooMany(f"more than {max_patterns} patterns; raise max_patterns, min_sup or min_disc")
    return result


def all_frequent(pairs: DataFrame, min_sup: float, min_disc: float = 0.0, **options: object) -> DataFrame:
    """All patterns of the two thresholds."""
    return mine(pairs, min_sup, min_disc, closed=False, **options)


def closed(pairs: DataFrame, min_sup: float, min_disc: float = 0.0, **options: object) -> DataFrame:
    """The closed ones among them."""
    return mine(pairs, min_sup, min_disc, closed=True, **options)


def top_k(result: DataFrame, k: int, by: str = "gain") -> DataFrame:
    """The k best by gain or sup; ties go by the other, then by the pattern."""
    other = "sup" if by == "gain" else "gain"
    return result.orderBy(F.round(by, 9).desc(), F.round(other, 9).desc(), "pl", "pr").limit(k)


def top_k_by_size(result: DataFrame, k: int, by: str = "gain") -> DataFrame:
    """The k best for each number of events."""
    out = result.withColumn("n_events", F.size("pl") + F.size("pr"))
    w = Window.partitionBy("n_events").orderBy(F.round(by, 9).desc(), "pl", "pr")
    return out.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def single_postings(seqs: DataFrame, min_sup: int, max_len: int | None = None) -> DataFrame:
    """(pat, sid, ...) for every frequent sequence of events and every sequence (sid, seq, ...) that has it; sup counts sequences."""
    keep = [c for c in seqs.columns if c != "seq"]
    rows = seqs.withColumn("pat", F.array().cast("array<int>")).withColumn("pos", F.lit(0))
    out, size = None, 0
    while max_len is None or size < max_len:
        more = rows.withColumn("ev", F.explode(F.array_distinct(suffix(F.col("seq"), F.col("pos")))))
        kids = checkpoint(more.groupBy("pat", "ev").agg(F.count("*").alias("n")).where(F.col("n") >= min_sup).select("pat", "ev"))
        n = kids.count()
        if not n:
            break
        rows = more.join(F.broadcast(kids) if n <= BROADCAST else kids, ["pat", "ev"])
        rows = checkpoint(rows.select(*keep, "seq", F.array_append("pat", F.col("ev")).alias("pat"), next_pos(F.col("seq"), F.col("pos"), F.col("ev")).alias("pos")))
        now = rows.select("pat", *keep)
        out = now if out is None else out.unionAll(now)
        size += 1
    return out if out is not None else rows.select("pat", *keep).limit(0)


def single(seqs: DataFrame, min_sup: int, *, engine: str = "levels", max_len: int | None = None) -> DataFrame:
    """(pat, sup) of the frequent sequences of (sid, seq); engine "prefixspan" asks Spark's own miner."""
    if engine == "prefixspan":
        from pyspark.ml.fpm import PrefixSpan

        n = seqs.count()
        items = seqs.select(F.transform("seq", lambda x: F.array(x)).alias("sequence"))
        ps = PrefixSpan(minSupport=max(0.0, (min_sup - 0.5) / max(1, n)), maxPatternLength=max_len or 64)
        got = ps.findFrequentSequentialPatterns(items).where(F.col("freq") >= min_sup)
        return got.where(F.forall("sequence", lambda x: F.size(x) == 1)).select(F.flatten("sequence").alias("pat"), F.col("freq").alias("sup"))
    return single_postings(seqs, min_sup, max_len).groupBy("pat").agg(F.count("*").alias("sup"))


def baseline(pairs: DataFrame, min_sup: float, min_disc: float = 0.0, *, strategy: str = "postings", max_len: int | None = None, max_candidates: int = 50_000_000) -> DataFrame:
    """All frequent and discriminative patterns by taking pairs apart: mine the single sequences of both sides, then recombine.

    All frequent sequences are needed, not only closed ones. strategy "cross" pairs every two of them and tests each
    candidate on every pair, as the plain method does; more than max_candidates is an error. "postings" meets them on
    the pairs they share, so candidates that occur nowhere are never made. Rows are counted, as mine() does: each gets a
    number of its own, so a pair_id may repeat.
    """
    pairs = checkpoint(clean(pairs).withColumn("pair_id", F.monotonically_increasing_id()))
    min_sup = threshold(pairs, min_sup)
    pos, neg = score.totals(pairs)
    side = lambda c, s: pairs.select("pair_id", F.lit(s).alias("side"), "label", F.col(c).alias("seq"))
    posts = single_postings(side("left", 0).unionAll(side("right", 1)), min_sup, max_len)
    if strategy == "cross":
        pats = checkpoint(posts.select("pat").distinct())
        n = pats.count()
        if n * (n + 1) // 2 > max_candidates:
            raise TooMany(f"{n} sequences make {n * (n + 1) // 2} candidates; at most {max_candidates} are meant")
        cand = pats.select(F.col("pat").alias("pl")).crossJoin(pats.select(F.col("pat").alias("pr"))).where("pl <= pr")
        met = cand.join(pairs, occurs(F.col("pl"), F.col("pr"), F.col("left"), F.col("right")))
    elif strategy == "postings":
        a = posts.where("side = 0").select("pair_id", "label", F.col("pat").alias("x"))
        b = posts.where("side = 1").select("pair_id", F.col("pat").alias("y"))
        met = a.join(b, "pair_id").select("pair_id", "label", F.least("x", "y").alias("pl"), F.greatest("x", "y").alias("pr")).distinct()
    else:
        raise ValueError(f"unknown strategy {strategy}")
    n = met.groupBy("pl", "pr").agg(F.sum("label").cast("long").alias("p"), F.count("*").alias("sup")).where(support.frequent(min_sup))
    n = support.scored(n.withColumn("q", F.col("sup") - F.col("p")), pos, neg)
    return n.where(support.discriminative(min_disc)).select("pl", "pr", "p", "q", "sup", "gain")
