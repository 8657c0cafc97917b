"""URL filters: host and path rules, and gradient-boosted trees on lexical features where no rule speaks."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample

# Fixed values: (verdict, host, path prefix).
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
# Words in a host that mark a labelled url as unwanted, where no rule does.
UNWANTED = ("casino", "pills", "bets", "adult", "spam", "porn", "viagra", "loan")
#: Labelled urls of each verdict that trees are trained on, at most.
SAMPLE = 4000

NAMES = ("length", "host_length", "path_length", "depth", "digit_share", "entropy", "parameters", "query_length", "hyphens", "host_labels", "fragment", "vowel_share", "longest_label", "suffix_rate", "file_suffix_rate")


def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path). Null, or no ://: both empty."""
    u = F.coalesce(url, F.lit(""))
    at = F.instr(u, "://")
    rest = F.when(at > 0, F.substr(u, at + 3)).otherwise("")
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substr(rest, F.length(host) + 1), r"^[^?#]*", 0)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path


def rule_for(host: Column, path: Column, rules: Sequence[tuple[str, str, str]] = RULES) -> tuple[Column, Column]:
    """(rule as host + path, its verdict) of the longest rule that fits; null where none does. A tie goes to block."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[0] == "block")):  # the longest is asked first
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(p))
        rule, verdict = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def _suffixes(url: str) -> tuple[str, str]:
    rest = url.split("://", 1)[-1]
    host = rest.split("/", 1)[0].split("?", 1)[0].split("#", 1)[0].lower()
    path = rest[len(host) :].split("?", 1)[0].split("#", 1)[0]
    last = path.rsplit("/", 1)[-1]
    return host.rsplit(".", 1)[-1], last.rsplit(".", 1)[-1] if "." in last else ("/" if path.endswith("/") else "")


def lexical(url: str | None, rates: tuple[dict[str, float], dict[str, float]], prior: float) -> list[float]:
    """Values of NAMES for a url; null is empty."""
    u = url or ""
    rest = u.split("://", 1)[-1]
    host = rest.split("/", 1)[0].split("?", 1)[0].split("#", 1)[0]
    tail = rest[len(host) :]
    path, _, query = tail.split("#", 1)[0].partition("?")
    n = max(1, len(u))
    counts = np.unique(list(u), return_counts=True)[1] / n if u else np.ones(1)
    labels = host.split(".")
    a, b = _suffixes(u)
    return [
        len(u), len(host), len(path), path.count("/"), sum(map(str.isdigit, u)) / n, float(-(counts * np.log2(counts)).sum()),
        query.count("&") + bool(query), len(query), host.count("-"), len(labels), float("#" in tail), sum(c in "aeiou" for c in host) / max(1, len(host)),
        max(map(len, labels)), rates[0].get(a, prior), rates[1].get(b, prior),
    ]


@dataclass
class Trees:
    """Boosted regression trees: nodes (feature, cut, left, right, value) of each, a leaf has feature -1."""

    base: float
    trees: list[list[tuple[int, float, int, int, float]]]
    rates: tuple[dict[str, float], dict[str, float]] = ({}, {})
    prior: float = 0.5

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        for t in self.trees:
            f, cut, left, right, value = (np.array(c) for c in zip(*t))
            at = np.zeros(len(x), dtype=int)
            while (inner := f[at] >= 0).any():
                go = x[np.arange(len(x)), np.maximum(f[at], 0)] <= cut[at]
                at = np.where(inner, np.where(go, left[at], right[at]), at)
            out += value[at]
        return out

    def probability(self, urls: Sequence[str | None]) -> np.ndarray:
        """That each url is to be blocked."""
        if not len(urls):
            return np.zeros(0)
        return 1 / (1 + np.exp(-self.margin(np.array([lexical(u, self.rates, self.prior) for u in urls], dtype=float))))


def _grow(x: np.ndarray, g: np.ndarray, h: np.ndarray, cuts: list[np.ndarray], binned: np.ndarray, depth: int, rate: float, l2: float) -> list[tuple]:
    nodes: list[tuple] = []

    def leaf(rows: np.ndarray) -> tuple:
        return (-1, 0.0, -1, -1, float(-rate * g[rows].sum() / (h[rows].sum() + l2)))

    def make(rows: np.ndarray, level: int) -> int:
        me = len(nodes)
        nodes.append(leaf(rows))
        if level == depth or len(rows) < 10:
            return me
        best = (1e-6, -1, 0)
        total_g, total_h = g[rows].sum(), h[rows].sum()
        for f, c in enumerate(cuts):
            if not len(c):
                continue
            gl = np.cumsum(np.bincount(binned[rows, f], g[rows], len(c) + 1))[:-1]
            hl = np.cumsum(np.bincount(binned[rows, f], h[rows], len(c) + 1))[:-1]
            gain = gl**2 / (hl + l2) + (total_g - gl) ** 2 / (total_h - hl + l2) - total_g**2 / (total_h + l2)
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (float(gain[k]), f, k)
        if best[1] < 0:
            return me
        goes = binned[rows, best[1]] <= best[2]
        left, right = make(rows[goes], level + 1), make(rows[~goes], level + 1)
        nodes[me] = (best[1], float(cuts[best[1]][best[2]]), left, right, 0.0)
        return me

    make(np.arange(len(x)), 0)
    return nodes


def train(urls: Sequence[str], blocked: Sequence[int], *, rounds: int = 60, depth: int = 3, rate: float = 0.2, l2: float = 1.0) -> Trees:
    """Boosting with logistic loss. Suffix rates are smoothed shares of blocked urls; without both classes the base rate is all."""
    y = np.array(blocked, dtype=float)
    prior = float((y.sum() + 1) / (len(y) + 2))
    base = math.log(prior / (1 - prior))
    if len(y) < 10 or y.min() == y.max():
        return Trees(base, [], prior=prior)
    rates: tuple[dict[str, float], dict[str, float]] = ({}, {})
    for k in (0, 1):
        seen: dict[str, list[float]] = {}
        for u, b in zip(urls, y):
            seen.setdefault(_suffixes(u)[k], []).append(b)
        rates[k].update({s: (sum(v) + 10 * prior) / (len(v) + 10) for s, v in seen.items() if len(v) >= 3})
    x = np.array([lexical(u, rates, prior) for u in urls], dtype=float)
    cuts = [np.unique(np.quantile(c, np.linspace(0.03, 0.97, 32))) for c in x.T]
    cuts = [c[c < col.max()] for c, col in zip(cuts, x.T)]
    binned = np.column_stack([np.searchsorted(c, col, "left") for c, col in zip(cuts, x.T)])
    model = Trees(base, [], rates, prior)
    f = np.full(len(x), base)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-f))
        tree = _grow(x, p - y, p * (1 - p), cuts, binned, depth, rate, l2)
        model.trees.append(tree)
        f += Trees(0.0, [tree]).margin(x)
    return model


def labelled(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES) -> DataFrame:
    """(page_id, url, block): urls that a rule or an unwanted host word labels, and plain ones without either as allowed."""
    host, path = split_url(F.col("url"))
    _, verdict = rule_for(host, path, rules)
    bad = F.rlike(host, F.lit("|".join(UNWANTED)))
    return pages.where(F.col("url").contains("://")).select("page_id", "url", F.when(bad, 1).when(verdict == "block", 1).otherwise(0).alias("block"))


def judge(pages: DataFrame, *, rules: Sequence[tuple[str, str, str]] = RULES, labels: DataFrame | None = None, sample: int = SAMPLE) -> DataFrame:
    """(page_id, host, path, rule, verdict, block_score) for every row; only page_id and url are read.

    The longest rule that fits decides; elsewhere the trees do, block from 0.5. They are trained on at most `sample`
    labelled urls of each label (page_id, url, block: by default labelled()). Null urls and urls without :// have empty
    host and path, fit no rule and are judged by the trees as empty texts.
    """
    rows = pages.select("page_id", "url")
    marks = labelled(rows, rules) if labels is None else labels.select("page_id", "url", "block")
    picked = bounded_sample(marks, ["block"], "url", sample)
    got = sorted({(r["url"], r["block"]) for r in picked.collect()})
    model = train([u for u, _ in got], [b for _, b in got])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            p = model.probability(b.column("url").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(p, pa.float64())], names=["page_id", "url", "block_score"])

    scored = rows.mapInArrow(run, "page_id long, url string, block_score double")
    host, path = split_url(F.col("url"))
    rule, verdict = rule_for(F.col("host"), F.col("path"), rules)
    out = scored.select("page_id", host.alias("host"), path.alias("path"), "block_score")
    return out.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, F.when(F.col("block_score") >= 0.5, "block").otherwise("allow")).alias("verdict"), "block_score")
