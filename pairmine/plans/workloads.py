"""The worked example and the experiment workloads as pair tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import metrics, mine
from ..sources import encode, pairs, synth
from ..sources.io import PAIRS, checkpoint

# The worked example over the events 1..7, with class labels.
EXAMPLE = (
    (1, [1, 2, 4, 4], [5, 3, 4, 4, 5], 1), (2, [1, 2, 4, 4], [5, 3, 4, 4, 5], 1), (3, [1, 2, 4, 4], [5, 3, 4, 4, 5], 1),
    (4, [1, 1, 2, 4, 4], [5, 3, 4, 4, 5], 1), (5, [2, 3, 4, 4], [5, 6, 7], 1), (6, [1, 2, 4, 4], [5, 3, 4, 4, 5], 0),
    (7, [1, 2, 4, 4], [5, 4, 3, 4, 5], 0), (8, [1, 2, 4, 4], [3, 4, 4], 0), (9, [1, 4, 4], [5, 3, 4, 5, 4], 0),
)
#: Values of the alphabet that synthetic sequences are over.
BRANDS = 25


def example(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(EXAMPLE), PAIRS)


def synthetic(spark: SparkSession, d: str, *, first: int, pnum: int, psize: int, pinst: int, seed: int = 1, alphabet: int = BRANDS) -> DataFrame:
    """Brand sequences of `first` orders with pnum patterns of up to psize events of 1..alphabet in pinst hosts each."""
    base = synth.base(pairs.order_sequences(spark, d, "p_brand"), seed, first)
    return synth.inject(base, synth.patterns(spark, pnum, psize, alphabet, seed), pinst, seed)


def generated(spark: SparkSession, d: int, *, pnum: int, psize: int, pinst: int = 100, seed: int = 1, n_events: int = 1000) -> DataFrame:
    """d generated sequences as pairs, with pnum patterns of up to psize events in pinst hosts each: the experiments' table, at their sizes."""
    base = checkpoint(synth.base(synth.generate(spark, d, seed, n_events=n_events), seed))
    return synth.inject(base, synth.patterns(spark, pnum, psize, n_events, seed), pinst, seed)


def coded(rows: DataFrame, least: float | None = None) -> tuple[DataFrame, DataFrame]:
    """(pairs as codes, dictionary) of token pairs. For a run of least support `least`, pairs are made without the tokens that occur less often: no pattern has them, and no gap that its pairs share. Their codes stay taken."""
    dictionary = checkpoint(encode.fit(rows, "left", "right"))
    used = dictionary if least is None else checkpoint(dictionary.where(F.col("freq") >= mine.threshold(rows, least)))
    return encode.transform(rows, used, "left", "right"), dictionary


def documents(spark: SparkSession, d: str, max_tokens: int | None = None, *, near: bool = False, stems: bool = False) -> DataFrame:
    """Duplicate documents against mismatched ones, as codes."""
    return coded(checkpoint(pairs.docs_pairs(spark, d, max_tokens, near=near, stems=stems)))[0]


def chat(spark: SparkSession, d: str, max_tokens: int | None = None, *, least: float | None = None) -> DataFrame:
    """True and rotated replies as codes; for a run of least support `least`, without rarer tokens."""
    return coded(checkpoint(pairs.chat_pairs(spark, d, max_tokens)), least)[0]


def sweep(spark: SparkSession, tables: dict[float, DataFrame], min_sups: dict[float, float], min_disc: float, *, variants: tuple[str, ...] = ("all", "closed"), max_patterns: int | None = 2_000_000, cap: float | None = None) -> list[dict]:
    """[{value, variant, seconds, patterns}] for each value of the parameter that is swept; a run over the guard, or cancelled after cap seconds, has patterns None."""
    out = []
    for value, table in tables.items():
        table = checkpoint(table)
        for v in variants:
            run = {"all": mine.all_frequent, "closed": mine.closed, "baseline": mine.baseline}[v]
            options = {} if v == "baseline" else {"max_patterns": max_patterns}
            try:
                s, n = metrics.timed(lambda run=run, table=table, value=value, options=options: run(table, min_sups[value], min_disc, **options), cap)
            except Exception as e:
                if "TooMany" not in str(e) and type(e).__name__ != "TooMany":
                    raise
                s, n = None, None
            out.append({"value": float(value), "variant": v, "seconds": s, "patterns": n})
    return out
