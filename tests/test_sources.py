"""Sources, sinks, encoding, synthetic data, measures."""

import random

import pytest
from pairmine.operators import features, metrics, mine
from pairmine.plans import workloads
from pairmine.sources import encode, io, pairs, synth
from pyspark.sql import functions as F

D = "/root/testdata/sf0.001"


def test_formats(spark, tmp_path):
    ex = workloads.example(spark)
    want = sorted((r.pair_id, r.left, r.right, r.label) for r in ex.collect())
    io.write_pairs(ex, path=str(tmp_path / "p"))
    ex.write.json(str(tmp_path / "j"))
    flat = ex.select("pair_id", F.array_join(F.col("left").cast("array<string>"), " ").alias("left"), F.array_join(F.col("right").cast("array<string>"), ",").alias("right"), "label")
    flat.write.option("header", True).csv(str(tmp_path / "c"))
    flat.select(F.concat_ws(";", "left", "right", "label")).write.text(str(tmp_path / "t"))
    for fmt, at in (("parquet", "p"), ("json", "j"), ("csv", "c")):
        got = io.read_pairs(spark, str(tmp_path / at), fmt)
        assert sorted((r.pair_id, r.left, r.right, r.label) for r in got.select("pair_id", "left", "right", "label").collect()) == want, fmt
    got = io.read_pairs(spark, str(tmp_path / "t"), "text")
    assert sorted((r.left, r.right, r.label) for r in got.collect()) == sorted(x[1:] for x in want)


def test_equal_text_lines_stay_apart(spark, tmp_path):
    spark.createDataFrame([("1 2;3;1",)] * 3 + [("4;5;0",)], "value string").write.text(str(tmp_path / "t"))
    got = io.read_pairs(spark, str(tmp_path / "t"), "text")
    assert got.count() == 4 == got.select("pair_id").distinct().count()
    counts = {(tuple(r.pl), tuple(r.pr)): r.sup for r in mine.all_frequent(got, 1).collect()}
    assert counts[(1,), (3,)] == 3 and counts == {(tuple(r.pl), tuple(r.pr)): r.sup for r in mine.baseline(got, 1).collect()}


def test_sinks(spark, tmp_path):
    ex = workloads.example(spark)
    io.write_patterns(mine.closed(ex, 4, 0.1), str(tmp_path / "x"))
    back = spark.read.parquet(str(tmp_path / "x"))
    assert back.count() == 5 and set(back.columns) >= {"pl", "pr", "sup", "gain"}
    try:
        io.write_pairs(ex, table_name="pairs_by_id", buckets=4)
        both = spark.table("pairs_by_id")
        assert both.count() == 9
        plan = both.alias("a").join(both.alias("b").hint("merge"), "pair_id")._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan
    finally:
        spark.sql("DROP TABLE IF EXISTS pairs_by_id")


def test_null_labels_are_refused(spark):
    df = spark.createDataFrame([(1, [1], [2], 1), (2, [1], [2], None)], "pair_id long, left array<int>, right array<int>, label int")
    for run in (mine.all_frequent, mine.baseline):
        with pytest.raises(Exception, match="without a label"):
            run(df, 1).collect()


def test_stems():
    from pairmine.functions.text import porter

    # Words and stems of the rules' public description.
    known = dict(zip("caresses ponies ties cats feed agreed plastered motoring sing conflated troubled sized hopping falling hissing failing filing happy sky relational conditional rational digitizer operator hopefulness formalize electrical goodness revival allowance adjustable replacement adoption activate effective probate rate cease controll roll".split(), "caress poni ti cat feed agre plaster motor sing conflat troubl size hop fall hiss fail file happi sky relat condit ration digit oper hope formal electr good reviv allow adjust replac adopt activ effect probat rate ceas control roll".split()))
    assert {w: porter(w) for w in known} == known and porter("über") == "über" and porter("a1b") == "a1b"


def test_median_is_exact(spark):
    rng = random.Random(3)
    for values in ([], [2.5], [1.0, 4.0], [5.0] * 9000, [rng.gauss(0, 1) ** 9 for _ in range(9001)], [rng.random() for _ in range(20000)]):
        df = spark.createDataFrame([(v,) for v in values], "x double")
        want = sorted(values)
        n = len(want)
        assert pairs.median(df, "x") == (None if not n else (want[(n - 1) // 2] + want[n // 2]) / 2)


def test_ranks_are_those_of_one_window(spark):
    rows = spark.range(5000).select(F.col("id").alias("k"), (F.col("id") % 3).alias("g"))
    got = pairs.ranked(rows, pairs.number(F.col("k"), 1), "k", by="g").collect()
    digest = {r.k: r.d for r in rows.select("k", pairs.number(F.col("k"), 1).alias("d")).collect()}
    for g in range(3):
        order = sorted((r.k for r in got if r.g == g), key=lambda k: (digest[k], k))
        assert {r.k: r.r for r in got if r.g == g} == {k: i for i, k in enumerate(order)}


def test_subtrees_hand_work_back(spark):
    """With a budget of a few visits, patterns are handed back over many rounds; the result is the same."""
    from pairmine.operators import support, traverse
    from pairmine.operators.local import Settings

    ex = workloads.example(spark)
    pats = io.checkpoint(traverse.base(ex, support.frequent(4)))
    rows = io.checkpoint(traverse.base_rows(ex, pats, "canonical", "either", True))
    rounds: list[dict] = []
    got = mine.mine_subtrees(rows, pats, Settings(4, 0.0, 5, 4), rounds, budget=150)
    assert len(rounds) > 2 and got.count() == 241 == got.select("pl", "pr").distinct().count()


def test_many_children_are_joined_by_parent(spark, monkeypatch):
    from pairmine.operators import traverse

    ex = workloads.example(spark)
    want = {(tuple(r.pl), tuple(r.pr), r.sup) for r in mine.all_frequent(ex, 6).collect()}
    monkeypatch.setattr(traverse, "BROADCAST", -1)
    assert {(tuple(r.pl), tuple(r.pr), r.sup) for r in mine.all_frequent(ex, 6, local_rows=0).collect()} == want


def test_a_cancelled_run_has_no_rows(spark):
    t = io.checkpoint(workloads.generated(spark, 400, pnum=2, psize=40, pinst=100))
    assert metrics.timed(lambda: mine.all_frequent(t, 50), 4) == (4, None)
    s, n = metrics.timed(lambda: mine.closed(t, 90), 120)
    assert n and s < 120


def test_clean(spark):
    df = spark.createDataFrame([(1, None, [1, None, 2], 1), (2, [3], [4], None)], "pair_id long, left array<int>, right array<int>, label int")
    r = io.clean(df.where("pair_id = 1")).first()
    assert (r.left, r.right) == ([], [1, 2])
    with pytest.raises(Exception, match="without a label"):
        io.clean(df).collect()


def test_encode_round_trip(spark):
    rows = spark.createDataFrame([(1, ["b", "a", "b"], ["zz"]), (2, [], ["é", "a"])], "pair_id long, left array<string>, right array<string>")
    d = encode.fit(rows, "left", "right")
    assert {r.token: (r.code, r.freq) for r in d.collect()} == {"a": (1, 2), "b": (2, 2), "zz": (3, 1), "é": (4, 1)}
    coded = encode.transform(rows, d, "left", "right")
    assert {r.pair_id: (r.left, r.right) for r in coded.collect()} == {1: ([2, 1, 2], [3]), 2: ([], [4, 1])}
    back = encode.inverse(coded, d, "left", "right")
    assert sorted(back.collect()) == sorted(rows.collect())
    old, encode.INLINE = encode.INLINE, 1
    try:
        assert sorted(encode.transform(rows, d, "left", "right").collect()) == sorted(coded.collect())
    finally:
        encode.INLINE = old


def test_codes_are_looked_up_by_hash(spark):
    """Not by a map column, which is searched from its beginning for each token."""
    words = [f"w{i}" for i in range(3000)]
    rows = spark.createDataFrame([(i, words[i:] + ["unknown"] * (i % 2), None if i == 7 else words[: 20 * i]) for i in range(20)], "pair_id long, left array<string>, right array<string>").repartition(3)
    d = spark.createDataFrame([(i + 1, w) for i, w in enumerate(words)], "code int, token string")
    for out in (encode.transform(rows, d, "left", "right"), encode.inverse(encode.transform(rows, d, "left", "right"), d, "left", "right")):
        assert "element_at" not in out._jdf.queryExecution().toString().lower()
    got = {r.pair_id: (r.left, r.right) for r in encode.transform(rows, d, "left", "right").collect()}
    assert got == {i: (list(range(i + 1, 3001)), None if i == 7 else list(range(1, 20 * i + 1))) for i in range(20)}


def test_injected_patterns_are_recovered(spark):
    base = synth.base(synth.generate(spark, 300, mean=4, n_events=50).withColumnRenamed("key", "key"), 1)
    pats = synth.patterns(spark, 4, 6, 50)
    table = io.checkpoint(synth.inject(base, pats, 40))
    got = mine.closed(table, 30).collect()
    sub = lambda a, b: all(any(x == y for y in it) for it in [iter(b)] for x in a)
    for p in pats.collect():
        pl, pr = list(p.pl), list(p.pr)
        assert any((sub(pl, r.pl) and sub(pr, r.pr)) or (sub(pl, r.pr) and sub(pr, r.pl)) for r in got), p
    assert table.count() == base.count()


def test_no_copy_meets_its_own_master(spark):
    docs = spark.createDataFrame([(i, f"t{i % 7}") for i in range(40)], "doc_id long, digest string")
    dups = io.checkpoint(pairs.duplicates(docs))
    assert dups.count() == 33
    bad = pairs.mismatched(dups).join(dups.withColumnRenamed("master", "own"), "doc_id").where("master = own")
    assert bad.count() == 0 and pairs.mismatched(dups).count() == 33


def test_near_duplicates_are_whole(spark):
    """A group of 300 near and 250 exact copies, texts that differ or agree only after word 60, random families: as brute force has it."""
    rng = random.Random(5)
    words = [f"w{i}" for i in range(400)]
    text = lambda n: rng.choices(words, k=n)
    base, head, tail, copy = text(90), text(60), text(200), text(40)
    rows = []
    for i in range(300):
        edited = base.copy()
        edited[rng.randrange(90)] = f"x{i}"
        rows.append(edited)
    rows += [copy] * 250 + [head + text(200), head + text(200), text(60) + tail, text(60) + tail, ["a", "b"], ["a", "b"], ["a", "b", "c"], ["a", "b", "c"]]
    for _ in range(20):
        root = text(rng.randrange(20, 80))
        for _ in range(4):
            rows.append([w if rng.random() > 0.12 else rng.choice(words) for w in root])
    rng.shuffle(rows)
    texts = [(i, " ".join(r).upper() if i % 2 else ", ".join(r)) for i, r in enumerate(rows)]
    sets = [{tuple(r[j : j + 3]) for j in range(len(r) - 2)} for r in rows]
    want = {}
    for b, s in enumerate(sets):
        want[b] = next((a for a, t in enumerate(sets[:b]) if s and t and 2 * len(s & t) >= len(s | t)), None)
    got = pairs.near_duplicates(spark.createDataFrame([*texts, (9999, None)], "doc_id long, text string")).collect()
    assert len(got) > 548 and {r.doc_id: r.master for r in got} == {b: a for b, a in want.items() if a is not None}


def test_measures(spark):
    s = spark.createDataFrame([(0.9, 1), (0.8, 0), (0.8, 1), (0.1, 0)], "score double, label int")
    assert metrics.auc(s).first()[0] == pytest.approx(0.875)
    assert metrics.accuracy(s).first()[0] == pytest.approx(0.75)
    assert [(r.tpr, r.fpr) for r in metrics.roc(s).orderBy(F.desc("score")).collect()] == [(0.5, 0), (1, 0.5), (1, 1)]
    assert metrics.auc(s.where("label = 1")).first()[0] is None


def test_folds_are_stratified(spark):
    p = spark.range(100).select(F.col("id").alias("pair_id"), (F.col("id") % 4 == 0).cast("int").alias("label"))
    n = features.folds(p, 5).groupBy("fold").agg(F.count("*").alias("n"), F.sum("label").alias("y")).collect()
    assert all((r.n, r.y) == (20, 5) for r in n)


def test_plans(spark, monkeypatch):
    ex = workloads.example(spark)
    plan = pairs.orders_pairs(spark, D)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "ReadSchema" in plan
    scan = [x for x in plan.splitlines() if "ReadSchema" in x and "o_orderkey" in x][0]
    assert "o_totalprice" not in scan
    from pairmine.operators import project, support, traverse

    pats = io.checkpoint(traverse.base(ex, support.frequent(4)))
    rows = io.checkpoint(traverse.base_rows(ex, pats, "canonical", "either", True))
    kids = io.checkpoint(traverse.expand(project.append_counts(rows), pats, support.frequent(4)))
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        few = traverse.kid_rows(rows, kids, kids.count())._jdf.queryExecution().executedPlan().toString()
        monkeypatch.setattr(traverse, "BROADCAST", -1)
        many = traverse.kid_rows(rows, kids, kids.count())._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
    assert "Exchange hashpartitioning" not in few  # rows stay where they are
    # with many children rows cross one exchange by pattern, before any of their events is taken out
    assert many.count("Exchange hashpartitioning") <= 2 and many.index("Generate") < many.index("Exchange hashpartitioning")
    agg = traverse.base(ex, support.frequent(4))._jdf.queryExecution().executedPlan().toString()
    assert "partial_count" in agg and "partial_sum" in agg


def test_coded_for_a_run_leaves_rare_tokens_out_and_its_patterns_as_they_are(spark):
    rows = [(i, ["a", f"x{i}", "b", "c"][: 2 + i % 3], ["b", "a", f"y{i % 4}"], i % 2) for i in range(12)]
    table = spark.createDataFrame(rows, "pair_id long, left array<string>, right array<string>, label int")
    whole, _ = workloads.coded(table)
    kept, dictionary = workloads.coded(table, 0.5)
    assert kept.count() == 12 and dictionary.count() == 19  # a, b, c, x0 to x11, y0 to y3
    codes = {r.token: r.code for r in dictionary.collect()}
    assert {e for r in kept.collect() for e in r.left + r.right} == {codes["a"], codes["b"]}
    answer = lambda df: sorted((r.pl, r.pr, r.p, r.q) for r in mine.closed(df, 0.5).collect())
    assert answer(kept) == answer(whole) != []


def _documents(spark, at, rows):
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{at}/documents.parquet")
    return str(at)


def _as_sql(spark, d, *names):
    """Rows of queries and of their SQL over d, as sorted lists."""
    import duckdb
    from pairmine.plans import queries

    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{d}/documents.parquet/*.parquet')")
    for name in names:
        got = queries.QUERIES[name](spark, d)
        want = con.execute(queries.ORACLES[name])
        assert [c[0] for c in want.description] == got.columns
        yield name, sorted(map(tuple, got.collect())), sorted(want.fetchall())


TEXTS = ["A b c\nrest", "a B d\nrest", "", None, "!!\nx", "é é one\ntwo", "b\n" + "y" * 50]


def test_copies_are_not_taken_apart(spark, tmp_path, monkeypatch):
    """Pairs are made of their masters' lines: a line is tokenised and coded once however many copies it has, and none that isn't a master's."""
    from pairmine.plans import queries

    rows = [(i, TEXTS[i % 7] if i % 3 else f"only {i}", "en", "s", 1) for i in range(120)]
    d = _documents(spark, tmp_path, rows)
    seen = []
    fit = encode.fit
    monkeypatch.setattr(encode, "fit", lambda t, *c, **o: seen.append((t.count(), c)) or fit(t, *c, **o))
    queries.docs_pairs(spark, d).collect()
    assert seen == [(6, ("tokens",))]  # texts with copies; null is as empty
    queries.docs_frequent(spark, d).collect()
    assert seen[1:] == [(6, ("tokens",))]
    for name, got, want in _as_sql(spark, d, "docs_pairs", "docs_frequent", "docs_closed", "docs_stats", "docs_dictionary"):
        assert got == want != [], name


def test_pairs_of_repeated_doc_ids(spark, tmp_path):
    """Where a doc_id repeats, a copy's id may stand for another text as well; rows are the SQL's."""
    rows = [(i % 70, TEXTS[i % 6] if i % 3 else f"only {i % 9}", "en", "s", 1) for i in range(90)] + [(None, "A b c\nrest", "en", "s", 1)]
    for name, got, want in _as_sql(spark, _documents(spark, tmp_path, rows), "docs_pairs", "docs_frequent", "docs_closed"):
        assert got == want != [], name


def test_no_copies_make_no_pairs(spark, tmp_path):
    from pairmine.plans import queries

    d = _documents(spark, tmp_path, [(i, f"t {i}", "en", "s", 1) for i in range(9)])
    assert queries.docs_pairs(spark, d).count() == queries.docs_closed(spark, d).count() == queries.docs_frequent(spark, d).count() == 0

def test_rare_tokens_are_left_out_before_pairs_are_made(spark, tmp_path):
    """docs_closed and docs_frequent make pairs of the tokens that enough sides have; rows are the SQL's."""
    from pairmine.plans import queries

    line = lambda g: f"the {'of ' * (g % 3)}w{g} x{g} the\n{g}"
    d = _documents(spark, tmp_path, [(i, line(i % 20), "en", "s", 1) for i in range(100)])
    coded, least = queries._docs_coded(spark, d)
    assert least == 20 and coded.count() == 160
    assert {e for r in coded.collect() for e in r.left + r.right} == {1, 2}  # of, the; w0 to x19 come behind
    for name, got, want in _as_sql(spark, d, "docs_frequent", "docs_closed"):
        assert got == want != [], name


def test_events_are_looked_up_by_hash(spark):
    """Pairs are reduced to frequent events by a look-up in a set, neither in an array nor in a map, which are searched from their beginning."""
    from pairmine.operators import traverse

    rows = [(i, list(range(i, i + 40)), [i, 1000 + i], i % 2) for i in range(60)]
    t = spark.createDataFrame(rows, "pair_id long, left array<int>, right array<int>, label int")
    for least in (2, 20, 61):
        count = {}
        for _, a, b, _ in rows:
            for e in {*a, *b}:
                count[e] = count.get(e, 0) + 1
        out = traverse.reduce_pairs(t, least)
        keep = lambda x: [e for e in x if count[e] >= least]  # noqa: B023, E731
        assert sorted(tuple(r) for r in out.collect()) == [(i, keep(a), keep(b), y) for i, a, b, y in rows]
        plan = out._jdf.queryExecution().optimizedPlan().toString()
        assert "array_contains" not in plan and "map_contains" not in plan
