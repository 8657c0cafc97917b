"""Text to event tokens: words, stop words, stems."""

from __future__ import annotations

import pandas as pd
from pyspark.ml.feature import StopWordsRemover
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StringType

#: Languages whose stop-word lists Spark ships, by code.
LANGUAGES = {"en": "english", "de": "german", "fr": "french", "es": "spanish"}
# Porter's suffix rules of steps 2 to 4, with the replacement; step 4 only drops.
STEP_2 = {
    "ational": "ate", "tional": "tion", "enci": "ence", "anci": "ance", "izer": "ize", "abli": "able", "alli": "al", "entli": "ent", "eli": "e", "ousli": "ous",
    "ization": "ize", "ation": "ate", "ator": "ate", "alism": "al", "iveness": "ive", "fulness": "ful", "ousness": "ous", "aliti": "al", "iviti": "ive", "biliti": "ble",
}
STEP_3 = {"icate": "ic", "ative": "", "alize": "al", "iciti": "ic", "ical": "ic", "ful": "", "ness": ""}
STEP_4 = ("al", "ance", "ence", "er", "ic", "able", "ible", "ant", "ement", "ment", "ent", "ion", "ou", "ism", "ate", "iti", "ous", "ive", "ize")


def first_line(text: Column) -> Column:
    return F.substring_index(F.coalesce(text, F.lit("")), "\n", 1)


def tokens(text: Column) -> Column:
    """Lower-case runs of letters and digits, in order, repeats kept."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"[\p{L}0-9]+"), 0)


def stop_words(lang: str) -> list[str]:
    name = LANGUAGES.get(lang)
    return sorted({w.lower() for w in StopWordsRemover.loadDefaultStopWords(name)}) if name else []


def drop_stop(words: Column, stop: list[str]) -> Column:
    """Without stop words; repeats of other words stay."""
    if not stop:
        return words
    listed = F.array(*map(F.lit, stop))
    return F.filter(words, lambda w: ~F.array_contains(listed, w))


def _shape(word: str) -> str:
    """c for each consonant and v for each vowel; y is a vowel behind a consonant."""
    out = ""
    for ch in word:
        out += "v" if ch in "aeiou" or (ch == "y" and out[-1:] == "c") else "c"
    return out


def _measure(word: str) -> int:
    """How often a vowel run is followed by a consonant run."""
    return _shape(word).count("vc")


def _short_end(word: str) -> bool:
    """Whether the word ends consonant, vowel, consonant, the last none of w, x, y."""
    return _shape(word)[-3:] == "cvc" and word[-1] not in "wxy"


def _swapped(word: str, rules: dict[str, str], least: int) -> str:
    """word with the longest suffix that rules have replaced, if the rest's measure is over least."""
    end = max((x for x in rules if word.endswith(x)), key=len, default=None)
    if end is None or _measure(word[: len(word) - len(end)]) <= least:
        return word
    return word[: len(word) - len(end)] + rules[end]


def porter(word: str) -> str:
    """Porter's stem of a lower-case English word; words of two letters or with other characters stay."""
    if len(word) <= 2 or not word.isascii() or not word.isalpha():
        return word
    w = word
    if w.endswith("sses") or w.endswith("ies"):
        w = w[:-2]
    elif w.endswith("s") and not w.endswith("ss"):
        w = w[:-1]
    if w.endswith("eed"):
        w = w[:-1] if _measure(w[:-3]) > 0 else w
    else:
        cut = next((x for x in ("ed", "ing") if w.endswith(x) and "v" in _shape(w[: -len(x)])), None)
        if cut:
            w = w[: -len(cut)]
            if w.endswith(("at", "bl", "iz")):
                w += "e"
            elif len(w) > 1 and w[-1] == w[-2] and _shape(w)[-1] == "c" and w[-1] not in "lsz":
                w = w[:-1]
            elif _measure(w) == 1 and _short_end(w):
                w += "e"
    if w.endswith("y") and "v" in _shape(w[:-1]):
        w = w[:-1] + "i"
    w = _swapped(_swapped(w, STEP_2, 0), STEP_3, 0)
    end = max((x for x in STEP_4 if w.endswith(x)), key=len, default=None)
    if end and _measure(w[: -len(end)]) > 1 and (end != "ion" or w[-4:-3] in ("s", "t")):
        w = w[: -len(end)]
    if w.endswith("e"):
        rest = w[:-1]
        if _measure(rest) > 1 or (_measure(rest) == 1 and not _short_end(rest)):
            w = rest
    if w.endswith("ll") and _measure(w) > 1:
        w = w[:-1]
    return w


@F.pandas_udf(ArrayType(StringType()))
def stem_tokens(words: pd.Series) -> pd.Series:
    """Porter's stems of arrays of words: an Arrow function, as the rules ask for a word's run of vowels and consonants."""
    known: dict[str, str] = {}

    def one(w: str) -> str:
        if w not in known:
            known[w] = porter(w)
        return known[w]

    return words.map(lambda ws: None if ws is None else [one(w) for w in ws])
