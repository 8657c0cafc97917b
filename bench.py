"""Headline runs at $BENCH_SF_DIR on local[$BENCH_CPUS]: prints one JSON line.

Besides the seconds of each query it reports how the variants compare: closed against all frequent patterns over falling
least supports, and how both move with the number of pairs, of injected patterns, and with the patterns' size.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


#: Seconds after which a run that isn't expected to end is cancelled; it then counts so many, with no patterns.
CAP = 8.0


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", "8")
    conf = {"spark.sql.shuffle.partitions": str(2 * int(cpus)), "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC"}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    from pairmine.operators import metrics, mine
    from pairmine.plans import workloads
    from pairmine.sources import pairs
    from pairmine.sources.io import checkpoint

    queries: dict[str, float] = {}
    patterns: dict[str, int | None] = {}

    def run(name: str, f, cap: float | None = None) -> tuple[float, int | None]:
        s, n = metrics.timed(f, cap)
        queries[name], patterns[name] = round(s, 3), n
        print(name, round(s, 2), n, file=sys.stderr, flush=True)
        return s, n

    began = time.perf_counter()
    mine.all_frequent(workloads.example(spark), 4).count()  # compiles
    tables = {
        "orders": checkpoint(pairs.orders_pairs(spark, d)),
        "lineitem": checkpoint(pairs.lineitem_pairs(spark, d)),
        "userday": checkpoint(pairs.userday_pairs(spark, d)),
    }
    n = {k: t.count() for k, t in tables.items()}
    for k, share in (("orders", 0.3), ("lineitem", 0.01), ("userday", 0.01)):
        run(f"{k}_all", lambda k=k, share=share: mine.all_frequent(tables[k], share))
        run(f"{k}_closed", lambda k=k, share=share: mine.closed(tables[k], share))
    run("userday_baseline", lambda: mine.baseline(tables["userday"], 0.01))

    # the experiments' tables: generated sequences with injected patterns, 100 hosts each; thresholds as in the experiments
    ratios: dict[str, dict] = {}
    trends: dict[str, dict] = {}

    def table(first: int, pnum: int, psize: int):
        return checkpoint(workloads.generated(spark, first, pnum=pnum, psize=psize))

    def against(name: str, t, ms: float, cap: float, variants=("all",)) -> None:
        c = run(f"{name}_closed_{ms}", lambda: mine.closed(t, ms, 0.0001))
        for v, f in (("all", mine.all_frequent), ("baseline", mine.baseline)):
            if v in variants:
                x = run(f"{name}_{v}_{ms}", lambda f=f: f(t, ms, 0.0001), cap)
                ratios[f"{name}, min_sup {ms}, {v}"] = {k: round(r, 2) for k, r in metrics.ratio(x, c).items()}

    full = table(10_000, 10, 30)
    for ms in (100, 80, 60, 40, 20):  # all and baseline don't end: they are cancelled after CAP seconds
        against("d10k_p10_s30", full, ms, 12 * CAP if ms == 60 else CAP, ("all", "baseline") if ms in (100, 20) else ("all",))
    small = table(10_000, 10, 20)  # of a size at which all frequent patterns can still be listed
    for ms in (100, 60, 20):
        against("d10k_p10_s20", small, ms, 12 * CAP)
    wide = table(25_000, 30, 30)
    for ms in (100, 60, 20):
        against("d25k_p30_s30", wide, ms, CAP, ("all", "baseline") if ms == 60 else ())
    for name, values, make in (
        ("pairs", (5_000, 10_000, 15_000, 20_000, 25_000), lambda x: table(x, 30, 30)),
        ("patterns injected", (10, 20, 30, 40, 50), lambda x: table(10_000, x, 30)),
        ("size of patterns", (30, 32, 34, 36, 38), lambda x: table(10_000, 30, x)),
    ):
        trends[name] = {}
        for x in values:
            t = make(x)
            got = run(f"{name.replace(' ', '_')}_{x}", lambda t=t: mine.closed(t, 60, 0.0001))
            trends[name][x] = [round(got[0], 2), got[1]]
    copies = checkpoint(workloads.documents(spark, d, stems=True))  # whole first lines
    n["copies"] = copies.count()
    for ms in (10, 8, 6, 4):
        against("copies", copies, ms, CAP, ("all",) if ms in (10, 4) else ())
    run("copies_closed_2", lambda: mine.closed(copies, 2, 0.0001), 20 * CAP)
    total = time.perf_counter() - began
    print(json.dumps({"metric": "total_wall", "value": round(total, 2), "unit": "sec", "queries": queries, "sf": os.path.basename(d.rstrip("/")), "patterns": patterns, "ratios": ratios, "trends": trends, "cap": CAP, "pairs": n}))


if __name__ == "__main__":
    main()
