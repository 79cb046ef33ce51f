"""Suffix stripping by the published five-step rules for English, on distinct words only."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import functions as F

_V = "(?:[aeiou]|(?<=[^aeiou])y)"
# Suffixes and their replacements of the published rules (fixed values).
STEP2 = {"ational": "ate", "tional": "tion", "enci": "ence", "anci": "ance", "izer": "ize", "abli": "able", "alli": "al", "entli": "ent", "eli": "e", "ousli": "ous", "ization": "ize", "ation": "ate", "ator": "ate", "alism": "al", "iveness": "ive", "fulness": "ful", "ousness": "ous", "aliti": "al", "iviti": "ive", "biliti": "ble"}
STEP3 = {"icate": "ic", "ative": "", "alize": "al", "iciti": "ic", "ical": "ic", "ful": "", "ness": ""}
STEP4 = ("al", "ance", "ence", "er", "ic", "able", "ible", "ant", "ement", "ment", "ent", "ion", "ou", "ism", "ate", "iti", "ous", "ive", "ize")


def form(s: str) -> str:
    """c and v for each letter; y is a vowel after a consonant."""
    out = ""
    for i, ch in enumerate(s):
        out += "v" if ch in "aeiou" or (ch == "y" and i and out[-1] == "c") else "c"
    return out


def measure(s: str) -> int:
    return len(re.findall("v+c+", form(s)))


def short_end(s: str) -> bool:
    return form(s).endswith("cvc") and s[-1] not in "wxy"


def longest(w: str, suffixes) -> str | None:
    return max((x for x in suffixes if w.endswith(x)), key=len, default=None)


def stem_word(w: str) -> str:
    if len(w) < 3 or not w.isascii() or not w.isalpha():
        return w
    if w.endswith("sses") or w.endswith("ies"):
        w = w[:-2]
    elif w.endswith("s") and not w.endswith("ss"):
        w = w[:-1]
    if w.endswith("eed"):
        w = w[:-1] if measure(w[:-3]) > 0 else w
    elif (x := longest(w, ("ed", "ing"))) and "v" in form(w[: -len(x)]):
        w = w[: -len(x)]
        if w.endswith(("at", "bl", "iz")):
            w += "e"
        elif len(w) > 1 and w[-1] == w[-2] and form(w)[-1] == "c" and w[-1] not in "lsz":
            w = w[:-1]
        elif measure(w) == 1 and short_end(w):
            w += "e"
    if w.endswith("y") and "v" in form(w[:-1]):
        w = w[:-1] + "i"
    for rules in (STEP2, STEP3):
        if (x := longest(w, rules)) and measure(w[: -len(x)]) > 0:
            w = w[: -len(x)] + rules[x]
    if (x := longest(w, STEP4)) and measure(w[: -len(x)]) > 1 and (x != "ion" or w[: -len(x)].endswith(("s", "t"))):
        w = w[: -len(x)]
    if w.endswith("e") and (measure(w[:-1]) > 1 or (measure(w[:-1]) == 1 and not short_end(w[:-1]))):
        w = w[:-1]
    return w[:-1] if w.endswith("ll") and measure(w) > 1 else w


def _stems(words: pd.Series) -> pd.Series:
    return words.map(stem_word, na_action="ignore")


def stem(column: str):
    """Column of stems; meant for distinct words."""
    return F.pandas_udf(_stems, "string")(column)
