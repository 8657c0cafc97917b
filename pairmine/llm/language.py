"""Language by cross-parsing: the fewest phrases of a language's labelled text that make up the document."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, held_out
from .wordhash import lean

#: Whole labelled documents of each language, and characters of all of them, that the automata are built from, at most.
SAMPLE_DOCS, SAMPLE_CHARS = 128, 51_200
#: Documents of more than this part of SAMPLE_CHARS aren't chosen, unless a language has no others.
LONG = 8
#: Languages, at most; more raise an error.
MOST_LANGUAGES = 64
#: Symbols of the automata; if the samples have more letters, the rarer ones share SHARED of them by code point.
SYMBOLS, SHARED = 96, 32
#: A shorter sample counts as one of so many characters when phrases are weighted.
LEAST_CHARS = 2000
#: Characters parsed in a row; a longer text is parsed in pieces whose phrases add up.
PIECE = 512


def suffix_automaton(codes: np.ndarray, symbols: int) -> np.ndarray:
    """Transitions [state, symbol] of the suffix automaton of a sequence, 0 the root and -1 none."""
    nxt = np.full((2 * len(codes) + 2, symbols), -1, dtype=np.int32)
    link, length = [-1], [0]
    last = 0
    for c in codes.tolist():
        cur = len(length)
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and nxt[p, c] < 0:
            nxt[p, c] = cur
            p = link[p]
        if p >= 0:
            q = int(nxt[p, c])
            if length[p] + 1 == length[q]:
                link[cur] = q
            else:
                twin = len(length)
                length.append(length[p] + 1)
                link.append(link[q])
                nxt[twin] = nxt[q]
                while p >= 0 and nxt[p, c] == q:
                    nxt[p, c] = twin
                    p = link[p]
                link[q] = link[cur] = twin
        last = cur
    return nxt[: len(length)]


@dataclass
class Languages:
    """names; code: symbol of each code point (0 for what ends every match); tables: an automaton for each name; weights: what a phrase of each counts."""

    names: list[str]
    code: np.ndarray
    tables: list[np.ndarray]
    weights: np.ndarray

    def phrases(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """([text, language] phrases of the cross-parse, letters of each text)."""
        n, m = len(texts), len(self.names)
        out, letters = np.zeros((n, m)), np.zeros(n, dtype=np.int64)
        rows, owners = [], []
        for i, t in enumerate(texts):
            if not t:
                continue
            points = np.frombuffer(t.lower().encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
            c = self.code[np.minimum(points, len(self.code) - 1)]
            letters[i] = sum(map(str.isalpha, t)) if not (c > 1).any() else int((c > 1).sum())
            for k in range(0, len(c), PIECE):
                rows.append(c[k : k + PIECE])
                owners.append(i)
        # pieces of like length are parsed side by side, a character of each at a time
        order = sorted(range(len(rows)), key=lambda r: -len(rows[r]))
        for at in range(0, len(order), 4096):
            some = order[at : at + 4096]
            size = np.array([len(rows[r]) for r in some])
            block = np.zeros((size[0], len(some)), dtype=np.int16)
            for j, r in enumerate(some):
                block[: size[j], j] = rows[r]
            own = np.array([owners[r] for r in some])
            active = np.searchsorted(-size, -np.arange(size[0]), "left")  # pieces longer than each position
            for lang, table in enumerate(self.tables):
                flat, width = table.ravel(), table.shape[1]
                root = np.maximum(table[0], 0)
                state, count = np.zeros(len(some), dtype=np.int64), np.ones(len(some), dtype=np.int64)
                for pos in range(size[0]):
                    a = active[pos]
                    c = block[pos, :a]
                    to = flat[state[:a] * width + c]
                    failed = to < 0
                    count[:a] += failed
                    state[:a] = np.where(failed, root[c], to)
                np.add.at(out[:, lang], own, count)
        return out, letters

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """(language with the fewest weighted phrases, und without letters; share of the evidence for it, 0 to 1). Ties go to the first name."""
        phrases, letters = self.phrases([t or "" for t in texts])
        if not self.names:
            return ["und"] * len(texts), np.zeros(len(texts))
        # phrases grow longer with the logarithm of what they may be copied from; where all languages tie, nothing was matched
        tie = (phrases == phrases[:, :1]).all(1, keepdims=True)
        phrases = np.where(tie, phrases, phrases * self.weights)
        best = phrases.argmin(1)
        z = np.clip(phrases - phrases.min(1, keepdims=True), 0, 50) * 0.5
        e = np.exp(-z)
        score = np.where(letters > 0, e[np.arange(len(best)), best] / e.sum(1), 0.0)
        return [self.names[b] if k else "und" for b, k in zip(best, letters)], score


def build(samples: dict[str, str], symbols: int = SYMBOLS) -> Languages:
    """Automata of {language: text}. Symbol 0 stands for letters that no sample has, 1 for all that aren't letters.

    A phrase counts by the logarithm of its language's characters, so samples may differ in length.
    """
    names = sorted(samples)
    counts: dict[str, int] = {}
    for t in samples.values():
        for ch in t.lower():
            if ch.isalpha():
                counts[ch] = counts.get(ch, 0) + 1
    ranked = sorted(counts, key=lambda ch: (-counts[ch], ch))
    known = ranked if len(ranked) <= symbols - 2 else ranked[: symbols - 2 - min(SHARED, symbols - 3)]
    shared = symbols - 2 - len(known) if len(known) < len(ranked) else 0
    code = np.zeros(0x110000, dtype=np.int16)
    for p in range(len(code)):
        if not chr(p).isalpha():
            code[p] = 1
    for k, ch in enumerate(ranked):
        code[ord(ch)] = 2 + (k if k < len(known) else len(known) + ord(ch) % shared)
    tables = []
    for name in names:
        points = np.frombuffer(samples[name].lower().encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        c = code[np.minimum(points, len(code) - 1)]
        c = c[(c != 1) | np.r_[True, c[:-1] != 1]] if len(c) else c
        table = suffix_automaton(c, len(known) + shared + 2)
        table[:, 0] = -1
        tables.append(table)
    logs = np.log([max(LEAST_CHARS, len(samples[name])) for name in names])
    return Languages(names, code, tables, logs / logs.max() if names else logs)


def fit(docs: DataFrame, *, docs_each: int = SAMPLE_DOCS, chars_each: int = SAMPLE_CHARS) -> Languages:
    """Automata from labelled documents of each language that aren't held out: at most docs_each, and whole ones as far as chars_each characters go (the bounds of the fit).

    They come by a hash of doc_id, from those of at most chars_each / LONG characters. A language all of whose documents
    are longer is learned from its shortest one, whole.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", "lang", F.length("text").alias("size"))
    names = rows.select("lang").distinct().limit(MOST_LANGUAGES + 1).count()
    if names > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    picked = bounded_sample(rows.where(F.col("size") <= chars_each // LONG), ["lang"], "doc_id", docs_each)
    least = rows.where("doc_id is not null").groupBy("lang").agg(F.min(F.struct("size", F.xxhash64("doc_id").alias("h"), "doc_id")).alias("m"))
    picked = picked.unionByName(least.where(F.col("m.size") > chars_each // LONG).select("lang", "m.doc_id")).distinct()
    got = docs.where("text is not null").select("doc_id", "lang", "text").join(F.broadcast(picked), ["doc_id", "lang"]).withColumn("h", F.xxhash64("doc_id"))
    samples: dict[str, list[str]] = {}
    used: dict[str, int] = {}
    for r in sorted(got.collect(), key=lambda r: (r["lang"], r["h"], r["doc_id"], r["text"])):
        n = used.get(r["lang"], 0)
        if not n or n + len(r["text"]) <= chars_each:
            used[r["lang"]] = n + len(r["text"])
            samples.setdefault(r["lang"], []).append(r["text"])
    return build({k: "\n".join(v) for k, v in samples.items()})


def identify(docs: DataFrame, model: Languages) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for every row. Whole texts are parsed; null and letterless texts are und with score 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for b in batches:
            names, s = model.predict(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(names, pa.string()), pa.array(s)], names=["doc_id", "lang_pred", "score"])

    out = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
