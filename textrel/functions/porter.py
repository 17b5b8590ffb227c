"""The Porter suffix stripper for lower-case English words, table-driven."""

from __future__ import annotations

import re

VOWEL = "aeiou"

#: Fixed values of the published algorithm: suffixes and replacements by step, longest match first.
STEP_2 = {
    "ational": "ate", "tional": "tion", "enci": "ence", "anci": "ance", "izer": "ize", "abli": "able", "alli": "al",
    "entli": "ent", "eli": "e", "ousli": "ous", "ization": "ize", "ation": "ate", "ator": "ate", "alism": "al",
    "iveness": "ive", "fulness": "ful", "ousness": "ous", "aliti": "al", "iviti": "ive", "biliti": "ble",
}
STEP_3 = {"icate": "ic", "ative": "", "alize": "al", "iciti": "ic", "ical": "ic", "ful": "", "ness": ""}
STEP_4 = (
    "al", "ance", "ence", "er", "ic", "able", "ible", "ant", "ement", "ment", "ent", "ion", "ou", "ism", "ate", "iti",
    "ous", "ive", "ize",
)


def _shape(word: str) -> str:
    """Mark each letter as consonant or vowel; y is a vowel after a consonant."""
    out = ""
    for i, ch in enumerate(word):
        vowel = ch in VOWEL or ch == "y" and i > 0 and out[-1] == "c"
        out += "v" if vowel else "c"
    return out


def measure(word: str) -> int:
    """Count vowel runs that a consonant run follows."""
    return len(re.findall("v+c+", _shape(word)))


def _double(word: str) -> bool:
    return len(word) > 1 and word[-1] == word[-2] and _shape(word)[-1] == "c"


def _short_end(word: str) -> bool:
    return _shape(word)[-3:] == "cvc" and len(word) > 2 and word[-1] not in "wxy"


def _replace(word: str, rules: dict[str, str]) -> str:
    for suffix in sorted(rules, key=len, reverse=True):
        if word.endswith(suffix):
            head = word[: len(word) - len(suffix)]
            return head + rules[suffix] if measure(head) > 0 else word
    return word


def _plural(word: str) -> str:
    for suffix, new in (("sses", "ss"), ("ies", "i"), ("ss", "ss"), ("s", "")):
        if word.endswith(suffix):
            return word[: len(word) - len(suffix)] + new
    return word


def _past(word: str) -> str:
    if word.endswith("eed"):
        return word[:-1] if measure(word[:-3]) > 0 else word
    for suffix in ("ed", "ing"):
        head = word[: len(word) - len(suffix)]
        if word.endswith(suffix):
            if "v" not in _shape(head):
                return word
            if head.endswith(("at", "bl", "iz")):
                return head + "e"
            if _double(head) and head[-1] not in "lsz":
                return head[:-1]
            return head + "e" if measure(head) == 1 and _short_end(head) else head
    return word


def _drop(word: str) -> str:
    for suffix in sorted(STEP_4, key=len, reverse=True):
        if word.endswith(suffix):
            head = word[: len(word) - len(suffix)]
            fits = measure(head) > 1 and (suffix != "ion" or head.endswith(("s", "t")))
            return head if fits else word
    return word


def stem(word: str) -> str:
    """Return the stem; words shorter than three letters, or not of a-z alone, stay."""
    if len(word) < 3 or not (word.isascii() and word.isalpha()):
        return word
    word = _past(_plural(word))
    if word.endswith("y") and "v" in _shape(word[:-1]):
        word = word[:-1] + "i"
    word = _drop(_replace(_replace(word, STEP_2), STEP_3))
    if word.endswith("e"):
        m = measure(word[:-1])
        if m > 1 or m == 1 and not _short_end(word[:-1]):
            word = word[:-1]
    return word[:-1] if measure(word) > 1 and _double(word) and word[-1] == "l" else word
