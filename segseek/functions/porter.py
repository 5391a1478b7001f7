"""The published suffix-stripping stemmer of five steps, applied to distinct terms through Arrow."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

STEP2 = {"ational": "ate", "tional": "tion", "enci": "ence", "anci": "ance", "izer": "ize", "abli": "able", "alli": "al", "entli": "ent", "eli": "e", "ousli": "ous", "ization": "ize", "ation": "ate", "ator": "ate", "alism": "al", "iveness": "ive", "fulness": "ful", "ousness": "ous", "aliti": "al", "iviti": "ive", "biliti": "ble"}
STEP3 = {"icate": "ic", "ative": "", "alize": "al", "iciti": "ic", "ical": "ic", "ful": "", "ness": ""}
STEP4 = "al ance ence er ic able ible ant ement ment ent sion tion ou ism ate iti ous ive ize".split()


def shape(word: str) -> str:
    """c and v for each letter; y after a consonant is a vowel."""
    out = ""
    for k, c in enumerate(word):
        out += "v" if c in "aeiou" or (c == "y" and k and out[-1] == "c") else "c"
    return out


def measure(stem: str) -> int:
    return len(re.findall("v+c+", shape(stem)))


def short_end(stem: str) -> bool:
    return shape(stem).endswith("cvc") and stem[-1:] not in "wxy"


def porter(word: str) -> str:
    if len(word) < 3:
        return word
    if word.endswith("sses") or word.endswith("ies"):
        word = word[:-2]
    elif word.endswith("s") and not word.endswith("ss"):
        word = word[:-1]
    if word.endswith("eed"):
        word = word[:-1] if measure(word[:-3]) > 0 else word
    elif m := re.match("(.+)(ed|ing)$", word):
        if "v" in shape(m[1]):
            word = m[1]
            if word.endswith(("at", "bl", "iz")):
                word += "e"
            elif len(word) > 1 and word[-1] == word[-2] and shape(word)[-1] == "c" and word[-1] not in "lsz":
                word = word[:-1]
            elif measure(word) == 1 and short_end(word):
                word += "e"
    if word.endswith("y") and "v" in shape(word[:-1]):
        word = word[:-1] + "i"
    for rules in (STEP2, STEP3):
        for end in sorted(rules, key=len, reverse=True):
            if word.endswith(end):
                word = word[: -len(end)] + rules[end] if measure(word[: -len(end)]) > 0 else word
                break
    for end in sorted(STEP4, key=len, reverse=True):
        if word.endswith(end):
            cut = len(end) - 1 if end in ("sion", "tion") else len(end)
            stem = word[: len(word) - (3 if end in ("sion", "tion") else cut)]
            word = stem if measure(stem) > 1 else word
            break
    if word.endswith("e") and (measure(word[:-1]) > 1 or (measure(word[:-1]) == 1 and not short_end(word[:-1]))):
        word = word[:-1]
    return word[:-1] if word.endswith("ll") and measure(word[:-1]) > 1 else word


def apply(terms: Column) -> Column:
    """Stem of each term; give it distinct terms and join back."""

    @F.pandas_udf("string")
    def stem(s: pd.Series) -> pd.Series:
        return s.map(porter, na_action="ignore")

    return stem(terms)


def apply_all(terms: Column) -> Column:
    """Stems of the terms of each array, with repeats; a null array stays null."""

    @F.pandas_udf("array<string>")
    def stems(s: pd.Series) -> pd.Series:
        seen: dict[str, str] = {}
        return s.map(lambda words: [seen.get(w) or seen.setdefault(w, porter(w)) for w in words], na_action="ignore")

    return stems(terms)
