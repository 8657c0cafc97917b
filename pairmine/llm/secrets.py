"""Secrets: three fixed kinds of spans, and a battery of randomness tests over long tokens.

Main path: DataFrame expressions only.

A run of 20 or more of A-Z a-z 0-9 + / _ - with its padding is a candidate. By its characters it is read as hex, letters
of one or both cases, base32, alphanumeric or base64, and three tests ask whether it could be uniformly random in that
alphabet: chi-squared over the symbols, runs above and below the alphabet's middle, and serial correlation of neighbours.
The chance of a least probability as small as that of the three is the token's p. Tokens whose randomness is rejected are text; the
others are reported. Both errors are controlled over the whole corpus, in each length class by itself, as short tokens
and long ones differ in power: random tokens among the rejected ones, and text among the reported ones.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import let, saved

# The spans that are always reported.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
LEAST = {"assign": 6, "access": 20, "hex": 24}
CANDIDATE = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{20,}={0,2}"

_DIGITS, _LOWER = "0123456789", "abcdefghijklmnopqrstuvwxyz"
#: name, characters a token may have, alphabet in order
ENCODINGS = (
    ("hex", "^[0-9a-f]+$", _DIGITS + "abcdef"),
    ("HEX", "^[0-9A-F]+$", _DIGITS + "ABCDEF"),
    ("lower", "^[a-z]+$", _LOWER),
    ("upper", "^[A-Z]+$", _LOWER.upper()),
    ("base32", "^[A-Z2-7]+=*$", _LOWER.upper() + "234567"),
    ("alnum36", "^[0-9a-z]+$", _DIGITS + _LOWER),
    ("letters", "^[A-Za-z]+$", _LOWER.upper() + _LOWER),
    ("alnum62", "^[0-9A-Za-z]+$", _DIGITS + _LOWER.upper() + _LOWER),
    ("base64", "", _LOWER.upper() + _LOWER + _DIGITS + "+/"),
)
#: Lower ends of the length classes.
LENGTHS = (20, 32, 48, 96)
#: False-discovery rate of the rejections, and of the reports.
RATE = 0.05
#: Tokens of a larger p are taken to be random: they tell how many random ones there are. As a bin, and in p.
RANDOM_BIN, RANDOM_P = 2, math.exp(-0.2)
#: Text among the reports has to exceed its rate by so many standard deviations before the limit is moved.
SURE = 1.645
#: Bins of -ln p; the last one is open.
BINS, PER_UNIT = 400, 10



def _spans(text: Column, pattern: str, kind: str) -> Column:
    """All matches, leftmost and non-overlapping, as (s, e, k, body): code points, end exclusive; body is what the length rule looks at."""
    whole = F.regexp_extract_all(text, F.lit(pattern), 0)
    body = F.regexp_extract_all(text, F.lit(pattern), 2) if kind == "assign" else whole
    between = F.split(text, pattern, -1)  # the same matches, so what stands before match i is between[i]
    parts = F.zip_with(F.zip_with(whole, body, lambda w, b: F.struct(w.alias("w"), b.alias("b"))), between, lambda m, g: F.struct(F.length(g).alias("g"), F.length(m["w"]).alias("n"), m["b"].alias("b")))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<s:int,e:int,k:string,b:string>>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        s = acc["at"] + x["g"]
        one = F.struct(s.alias("s"), (s + x["n"]).alias("e"), F.lit(kind).alias("k"), x["b"].alias("b"))
        return F.struct((s + x["n"]).alias("at"), F.concat(acc["out"], F.array(one)).alias("out"))

    return F.aggregate(F.filter(parts, lambda x: x["n"].isNotNull()), start, step, lambda acc: acc["out"])


def _kept(text: Column, kind: str, pattern: str, quick: str) -> Column:
    none = F.array().cast("array<struct<s:int,e:int,k:string,b:string>>")
    found = F.filter(_spans(text, pattern, kind), lambda x: F.length(x["b"]) >= LEAST.get(kind, 0))
    return F.when(F.rlike(text, F.lit(quick)), found).otherwise(none)


def _upper_tail(z: Column) -> Column:
    """P(Z > z) of a standard normal, by a logistic curve in z and its cube."""
    return 1 / (1 + F.exp(F.greatest(F.lit(-60.0), F.least(F.lit(60.0), 1.5976 * z + 0.07056 * z * z * z))))


def token_p(token: Column) -> Column:
    """Probability, by the three tests, of a token as odd as this if it is random in its encoding."""
    alphabet = F.lit(ENCODINGS[-1][2])
    for _, pattern, letters in reversed(ENCODINGS[:-1]):
        alphabet = F.when(F.rlike(token, F.lit(pattern)), F.lit(letters)).otherwise(alphabet)
    read = F.struct(F.rtrim(F.translate(token, "-_=", "+/ ")).alias("t"), alphabet.alias("letters"))

    def numbers(r: Column) -> Column:
        chars = F.split(r["t"], "")
        x = F.transform(chars, lambda c: F.instr(r["letters"], c).cast("double"))
        n, a = F.length(r["t"]).cast("double"), F.length(r["letters"]).cast("double")
        return F.struct(r["t"].alias("t"), chars.alias("chars"), x.alias("x"), n.alias("n"), a.alias("a"))

    def battery(r: Column) -> Column:
        t, n, a, x = r["t"], r["n"], r["a"], r["x"]
        square = F.aggregate(F.array_distinct(r["chars"]), F.lit(0.0), lambda acc, c: acc + F.pow((n - F.length(F.replace(t, c, F.lit("")))), F.lit(2.0)))
        chi = (square * a / n - n - (a - 1)) / F.sqrt(F.greatest(F.lit(1e-9), 2.0 * (a - 1) * (n - 1) / n))
        bits = F.array_join(F.transform(x, lambda v: F.when(v > r["a"] / 2, "1").otherwise("0")), "")
        runs = F.length(F.regexp_replace(bits, r"(.)\1+", "$1")).cast("double")
        ones = F.aggregate(x, F.lit(0.0), lambda acc, v: acc + F.when(v > r["a"] / 2, 1.0).otherwise(0.0))
        mean = F.aggregate(x, F.lit(0.0), lambda acc, v: acc + v) / n
        square_x = F.aggregate(x, F.lit(0.0), lambda acc, v: acc + v * v)
        pair = F.aggregate(F.zip_with(F.slice(x, 1, F.size(x) - 1), F.slice(x, 2, F.size(x) - 1), lambda p, q: p * q), F.lit(0.0), lambda acc, v: acc + v)
        return F.struct(n.alias("n"), chi.alias("chi"), runs.alias("runs"), ones.alias("ones"), mean.alias("mean"), (square_x - n * mean * mean).alias("var"), pair.alias("pair"))

    def combined(r: Column) -> Column:
        n, both = r["n"], 2.0 * r["ones"] * (r["n"] - r["ones"])
        sd = F.sqrt(F.greatest(F.lit(1e-9), both * (both - n) / (n * n * (n - 1))))
        run_z = F.when(both > n, F.abs(r["runs"] - 1 - both / n) / sd).otherwise(6.0)
        corr_z = F.when(r["var"] > 1e-9, F.abs((r["pair"] - (n - 1) * r["mean"] * r["mean"]) / r["var"]) * F.sqrt(n)).otherwise(6.0)
        least = F.least(_upper_tail(r["chi"]), F.least(F.lit(1.0), 2 * _upper_tail(run_z)), F.least(F.lit(1.0), 2 * _upper_tail(corr_z)))
        # the chance that the least of three independent ones is as small; 1 - (1 - x)^3 without loss for a small x
        return least * (3 - 3 * least + least * least)

    return let(let(let(read, numbers), battery), combined)


def length_class(n: Column) -> Column:
    out = F.lit(0)
    for i, least in enumerate(LENGTHS):
        out = F.when(n >= least, i).otherwise(out)
    return out


def scan(docs: DataFrame, *keep: str) -> DataFrame:
    """row: keep as one struct, so that no name clashes; arrays assign, access, hex of spans (s, e, k, b); random of (s, e, k, c, bin): candidates outside all others with their length class and bin of p."""
    d = docs.select(F.struct(*keep).alias("row"), F.coalesce(F.col("text"), F.lit("")).alias("__t"))
    t = F.col("__t")
    d = d.select(
        "row",
        _kept(t, "assign", ASSIGN, r"(?i)(?:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]").alias("assign"),
        _kept(t, "access", ACCESS, r"AKIA[A-Z0-9]{16}").alias("access"),
        _kept(t, "hex", HEX, r"[0-9a-f]{24}").alias("hex"),
        _kept(t, "random", CANDIDATE, r"[A-Za-z0-9+/_-]{20}").alias("__c"),
    )
    d = d.withColumn("__base", F.concat("assign", "access", "hex"))
    outside = F.filter("__c", lambda x: ~F.exists("__base", lambda b: (b["s"] < x["e"]) & (x["s"] < b["e"])))

    def rated(x: Column) -> Column:
        p = F.greatest(token_p(x["b"]), F.lit(math.exp(-BINS / PER_UNIT)))
        return F.struct(x["s"].alias("s"), x["e"].alias("e"), F.lit("random").alias("k"), length_class(x["e"] - x["s"]).alias("c"), F.floor(-F.log(p) * PER_UNIT).cast("int").alias("bin"))

    return d.withColumn("random", F.transform(outside, rated)).drop("__c", "__base")


def thresholds(found: DataFrame, rate: float = RATE) -> dict[int, int]:
    """For each length class, the least bin whose tokens are rejected as text (BINS + 1: none is), from the counts of the bins.

    Of two limits the lesser. Rejected: step-up, a bin's p counts as its upper end, and the rejections are the bins from
    the least one where p * tokens / (tokens of at most that p) is within the rate. Reported: random tokens have
    uniform p, so those above RANDOM_P tell how many there are above any p; the reports are the bins up to the last one
    where what they hold beyond that is within the rate, or no surer than chance. A row a class comes to the driver.
    """
    counts = found.select(F.explode("random").alias("x")).groupBy("x.c", "x.bin").agg(F.count("*").alias("n"))
    whole = Window.partitionBy("c")
    falling = whole.orderBy(F.col("bin").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rising = whole.orderBy("bin").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rejected = F.exp(-F.col("bin") / PER_UNIT) * F.sum("n").over(whole) <= rate * F.sum("n").over(falling)
    random = (F.sum(F.when(F.col("bin") < RANDOM_BIN, F.col("n")).otherwise(0)).over(whole) + 1) / F.lit(1 - RANDOM_P)
    random = random * (1 - F.exp(-(F.col("bin") + 1) / PER_UNIT))
    reported = F.sum("n").over(rising)
    fine = reported - random <= rate * reported + SURE * F.sqrt(random)
    each = counts.select("c", "bin", rejected.alias("__r"), fine.alias("__f"))
    last = F.max(F.when(F.col("__f"), F.col("bin")))
    # a bin beyond the last occupied one that is fine holds nothing, unless a bin that isn't fine follows
    limits = each.groupBy("c").agg(F.min(F.when(F.col("__r"), F.col("bin"))).alias("r"), last.alias("f"), F.max("bin").alias("top"))
    got = {}
    for x in limits.collect():
        f = RANDOM_BIN if x["f"] is None else BINS + 1 if x["f"] == x["top"] else max(RANDOM_BIN, x["f"] + 1)
        got[x["c"]] = min(f, BINS + 1 if x["r"] is None else x["r"])
    return {i: got.get(i, BINS + 1) for i in range(len(LENGTHS))}


def all_spans(limits: dict[int, int]) -> Column:
    """Spans (s, rank of the kind, e, k) in order of s, then kind."""
    order = {"assign": 0, "access": 1, "hex": 2, "random": 3}

    def plain(kind: str) -> Column:
        return F.transform(kind, lambda x: F.struct(x["s"].alias("s"), F.lit(order[kind]).alias("o"), x["e"].alias("e"), x["k"].alias("k")))

    limit = F.array(*[F.lit(limits[i]) for i in range(len(LENGTHS))])
    kept = F.filter("random", lambda x: x["bin"] < F.element_at(limit, x["c"] + 1))
    extra = F.transform(kept, lambda x: F.struct(x["s"].alias("s"), F.lit(3).alias("o"), x["e"].alias("e"), x["k"].alias("k")))
    return F.array_sort(F.concat(plain("assign"), plain("access"), plain("hex"), extra))


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["k"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def find(docs: DataFrame, *, rate: float = RATE) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random) for every row.

    Null and empty texts have no spans; base_sha256 is then the digest of the empty text. Texts are read once: spans go
    to a checkpoint, the length classes' limits are counted from it, and the result is made of both.
    """
    found = saved(scan(docs, "doc_id"))
    limits = thresholds(found, rate)
    out = found.withColumn("__all", all_spans(limits)).withColumn("doc_id", F.col("row.doc_id"))
    base = F.filter("__all", lambda x: x["o"] < 3)
    size = lambda c: F.size(c).cast("long")
    return out.select(
        "doc_id",
        size("assign").alias("n_assign"),
        size("access").alias("n_access"),
        size("hex").alias("n_hex"),
        F.sha2(_joined(base).cast("binary"), 256).alias("base_sha256"),
        _joined(F.col("__all")).alias("spans"),
        size(F.filter("__all", lambda x: x["o"] == 3)).alias("n_random"),
    )


def redact(docs: DataFrame, *, rate: float = RATE, mark: str = "[SECRET]") -> DataFrame:
    """docs with every reported span replaced by mark (overlapping spans by one); no row goes. Columns stay; n_chars, if present, follows the text.

    Texts are scanned once: rows and spans go to a checkpoint, from which the limits are counted and the texts made.
    """
    columns = docs.columns
    found = saved(scan(docs, *columns))
    d = found.withColumn("__all", all_spans(thresholds(found, rate)))
    old = F.col("row").getField("text")
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        new = F.concat(acc["out"], F.substr(old, acc["at"] + 1, x["s"] - acc["at"]), F.lit(mark))
        return F.struct(F.greatest(acc["at"], x["e"]).alias("at"), F.when(x["s"] >= acc["at"], new).otherwise(acc["out"]).alias("out"))

    text = F.aggregate("__all", start, step, lambda acc: F.concat(acc["out"], F.substr(old, acc["at"] + 1)))
    d = d.select("row", F.when(F.size("__all") > 0, text).otherwise(old).alias("__new"))
    made = {"text": F.col("__new")}
    if "n_chars" in columns:
        made["n_chars"] = F.length("__new").cast(docs.schema["n_chars"].dataType)
    return d.select(*[made.get(c, F.col("row").getField(c)).alias(c) for c in columns])
