"""Phonetic keys of standardised names, as chains of replacements."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Ordered replacements of a simplified Metaphone key for standardised words.
METAPHONE = (
    (r"[^A-Z]+", ""), (r"^(?:KN|GN|PN)", "N"), (r"^AE", "E"), (r"^WR", "R"), (r"^X", "S"), (r"^WH", "W"), (r"MB$", "M"), (r"([B-DF-HJ-NP-TV-Z])\1+", "$1"),
    (r"SCH", "SK"), (r"CIA|TIA|TIO", "X"), (r"SH|CH", "X"), (r"TH", "0"), (r"PH", "F"), (r"C(?=[IEY])", "S"), (r"C", "K"), (r"DG(?=[IEY])", "J"), (r"G(?=[IEY])", "J"),
    (r"GH", ""), (r"Q", "K"), (r"V", "F"), (r"Z", "S"), (r"W(?![AEIOU])", ""), (r"Y(?![AEIOU])", ""), (r"(?<=[AEIOU])H(?![AEIOU])", ""), (r"(?<!^)[AEIOU]", ""), (r"(.)\1+", "$1"),
)

#: Ordered replacements of a key for Portuguese names: like-sounding consonants merge, vowels and H go.
PORTUGUESE = (
    (r"[^A-Z]+", ""), (r"Y", "I"), (r"BL|BR", "B"), (r"PH", "F"), (r"GL|GR|MG|NG|RG", "G"), (r"GE|GI|RJ|MJ|NJ", "J"), (r"CE|CI|CH|CS|RS|TS|X|Z|SH", "S"), (r"Q|CA|CO|CU|CK|C", "K"),
    (r"LH", "L"), (r"AO|AUM|GM|MD|OM|ON|N|RM", "M"), (r"PR", "P"), (r"L|R$", "R"), (r"TL|TR|CT|RT|ST|PT|LT", "T"), (r"W|U", "V"), (r"H", ""), (r"[AEIO]", ""), (r"(.)\1+", "$1"),
)


def _chain(c: Column, steps) -> Column:
    return reduce(lambda x, s: F.regexp_replace(x, s[0], s[1]), steps, c)


def soundex(c: Column) -> Column:
    """The built-in code of the letters of a name."""
    return F.soundex(F.regexp_replace(c, "[^A-Z]+", ""))


def metaphone(c: Column) -> Column:
    return _chain(c, METAPHONE)


def phonetic_pt(c: Column) -> Column:
    return _chain(c, PORTUGUESE)
