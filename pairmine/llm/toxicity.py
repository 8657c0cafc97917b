"""Toxicity by a weighted lexicon, matched by Aho-Corasick in folded text."""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, held_out
from .wordhash import lean

# Characters that are written for Latin letters, and the digits and signs that stand for letters.
HOMOGLYPHS = {
    "а": "a", "в": "b", "е": "e", "і": "i", "к": "k", "м": "m", "н": "h", "о": "o", "р": "p", "с": "c", "т": "t", "у": "y", "х": "x", "ѕ": "s", "ј": "j", "ԁ": "d",
    "α": "a", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "ı": "i", "ɡ": "g", "ⅼ": "l",
}
SUBSTITUTES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"}
# Words that start the lexicon, before labels weigh it, and phrases in which they are harmless.
SEEDS = ("idiot", "moron", "stupid", "loser", "scum", "trash", "clown", "worthless", "pathetic", "disgusting")
EXCEPTIONS = ("trash can", "trash bin", "clown fish", "circus clown", "sore loser", "stupid mistake")

#: Labelled documents of each class that weights are learned from, at most.
SAMPLE = {1: 3000, 0: 7000}
#: A learned stem has so many letters.
STEM = range(4, 8)

_FOLD = str.maketrans({**HOMOGLYPHS, **SUBSTITUTES, **{chr(0xFF41 + i): chr(97 + i) for i in range(26)}})
_APART = re.compile(r"[\W_]+")


def fold(text: str) -> str:
    """Lower case, look-alikes and digits as the letters they stand for, one blank between words and at both ends."""
    return f" {_APART.sub(' ', text.lower().translate(_FOLD)).strip()} "


@dataclass
class Lexicon:
    """weights: by pattern, a whole word ' word ' or the stem of words ' stem'; a, b, c: of the score's logit."""

    weights: dict[str, float]
    exceptions: tuple[str, ...] = EXCEPTIONS
    coef: tuple[float, ...] = (-4.0, 2.0, 2.0)
    _automaton: object = field(default=None, repr=False, compare=False)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_automaton": None}

    def automaton(self) -> ahocorasick.Automaton:
        if self._automaton is None:
            a = ahocorasick.Automaton()
            for p, w in self.weights.items():
                a.add_word(p, (len(p), w))
            for p in self.exceptions:
                a.add_word(f" {fold(p).strip()} ", (len(p) + 2, None))
            if len(a):
                a.make_automaton()
            self._automaton = a
        return self._automaton

    def features(self, text: str | None) -> tuple[float, float, int]:
        """(sum of the weights of matched words, that sum per 100 words, words matched). A word counts once, by its heaviest pattern; words inside an exception phrase don't."""
        folded = fold(text or "")
        a = self.automaton()
        if not len(a):
            return 0.0, 0.0, 0
        best: dict[int, float] = {}
        spared: list[tuple[int, int]] = []
        for end, (n, w) in a.iter(folded):
            at = end - n + 1
            if w is None:
                spared.append((at, end))
            elif w > best.get(at, 0.0):
                best[at] = w
        if spared and best:
            best = {at: w for at, w in best.items() if not any(x <= at < y for x, y in spared)}
        if not best:
            return 0.0, 0.0, 0
        total = sum(best.values())
        return total, 100 * total / max(1, folded.count(" ") - 1), len(best)

    def score(self, text: str | None) -> float:
        total, rate, _ = self.features(text)
        z = self.coef[0] + self.coef[1] * math.log1p(total) + self.coef[2] * math.log1p(rate)
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def _patterns(text: str) -> Iterator[tuple[str, tuple[str, str]]]:
    """Whole words and stems with the words beside them."""
    ws = fold(text).split()
    for i, w in enumerate(ws):
        if len(w) >= 3:
            beside = (ws[i - 1] if i else "", ws[i + 1] if i + 1 < len(ws) else "")
            yield f" {w} ", beside
            for n in STEM:
                if len(w) > n:
                    yield f" {w[:n]}", beside


def learn(rows: Iterable[tuple[str | None, int]], *, seeds: tuple[str, ...] = SEEDS, least_odds: float = 3.0, least: int = 5, least_texts: int = 2) -> Lexicon:
    """Weights from (text, label): the log odds of a pattern between the classes, where they reach least_odds.

    A pattern needs `least` distinct pairs of neighbours and `least_texts` toxic texts, so a text that is repeated or copied with edits
    counts for little. Seeds that the labels say nothing of keep a middle weight. Then the score's two slopes and its
    intercept are fitted by penalised logistic regression.
    """
    rows = [(t or "", int(y)) for t, y in rows]
    n_pos, n_neg = sum(y for _, y in rows) or 1, sum(1 - y for _, y in rows) or 1
    toxic = sorted({t for t, y in rows if y})
    df: Counter = Counter()
    for t in toxic:
        df.update({p for p, _ in _patterns(t)})
    df = Counter({p: n for p, n in df.items() if n >= least_texts})  # most patterns are of one text: they go before neighbours are gathered
    beside: dict[str, set] = {}
    for t in toxic:
        for p, b in _patterns(t):
            if p in df and len(got := beside.setdefault(p, set())) < least:
                got.add(hash(b))
    kept = {p for p, b in beside.items() if len(b) >= least}
    del beside
    neg: Counter = Counter()
    for t, y in rows:
        if not y:
            neg.update({p for p, _ in _patterns(t)} & kept)
    weights = {}
    for p in kept:
        odds = math.log((df[p] + 0.5) / (n_pos + 1)) - math.log((neg[p] + 0.5) / (n_neg + 1))
        if odds >= least_odds and neg[p] * 8 <= df[p]:
            weights[p] = round(odds, 4)
    for s in seeds:
        p = f" {s} "
        if not neg[p] or p in weights:
            weights.setdefault(p, 3.0)
    lex = Lexicon(weights)
    x = np.array([lex.features(t)[:2] for t, _ in rows] or [(0.0, 0.0)])
    y = np.array([y for _, y in rows] or [0], dtype=float)
    x = np.column_stack([np.ones(len(x)), np.log1p(x)])
    w = np.array(lex.coef)
    prior, strength = w.copy(), np.array([0.5, 0.5, 0.5])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - y) + strength * (w - prior)
        h = (x * (p * (1 - p))[:, None]).T @ x + np.diag(strength)
        step = np.linalg.solve(h, g)
        w = w - step
        if np.abs(step).max() < 1e-8:
            break
    lex.coef = tuple(float(v) for v in w)
    return lex


def fit(docs: DataFrame, labels: DataFrame, *, sample: dict[int, int] = SAMPLE, skip_held_out: bool = True) -> Lexicon:
    """A lexicon learned from at most sample[label] whole labelled documents of each label (the bound of the fit)."""
    marks = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where("toxic in (0, 1)")
    if skip_held_out:
        marks = marks.where(~held_out(F.col("doc_id")))
    picked = None
    for y, most in sample.items():
        part = bounded_sample(marks.where(F.col("toxic") == y), ["toxic"], "doc_id", most)
        picked = part if picked is None else picked.unionByName(part)
    got = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "toxic").toPandas()
    got = got.sort_values(["doc_id", "text"], kind="stable")
    return learn(list(zip(got["text"], got["toxic"])))


def keep_clean(docs: DataFrame, lexicon: Lexicon, *, threshold: float = 0.3) -> DataFrame:
    """The rows of docs that score below threshold, columns as they are whatever their names. Null and empty texts score as no match does."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for b in batches:
            clean = [lexicon.score(t.as_py()) < threshold for t in b.column("text")]
            yield b.filter(pa.array(clean, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def score_documents(docs: DataFrame, labels: DataFrame, *, threshold: float = 0.3) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row of docs; the lexicon is learned from the rows that aren't held out."""
    lexicon = fit(docs, labels)
    rows = docs.select("doc_id", "text")
    schema = "doc_id long, score double, predicted int"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for b in batches:
            s = np.array([lexicon.score(t.as_py()) for t in b.column("text")], dtype=float)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(s), pa.array((s >= threshold).astype("int32"))], names=["doc_id", "score", "predicted"])

    return rows.mapInArrow(run, schema).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def auc(scores: pd.Series, labels: pd.Series) -> float:
    """Area under the ROC curve, ties as halves."""
    r = scores.rank()
    pos = labels == 1
    n = int(pos.sum())
    return float((r[pos].sum() - n * (n + 1) / 2) / (n * (len(labels) - n))) if 0 < n < len(labels) else float("nan")
