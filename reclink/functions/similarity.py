"""Similarity of filter words: common bits h, bits of each side a and b, and measures made of them."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from .bloom import ngrams


def common(left: Sequence[Column], right: Sequence[Column]) -> Column:
    """h: bits set on both sides."""
    return sum((F.bit_count(x.bitwiseAND(y)) for x, y in zip(left, right)), F.lit(0)).cast("int")


def ones(words: Sequence[Column]) -> Column:
    return sum((F.bit_count(w) for w in words), F.lit(0)).cast("int")


def pairwise_counts(left: Sequence[Column], right: Sequence[Column], has_l: Column, has_r: Column) -> tuple[Column, Column, Column]:
    """h, a, b over the fields that both sides have: a missing field leaves all three."""
    both = has_l.bitwiseAND(has_r)
    on = [both.bitwiseAND(F.lit(1 << i)) != 0 for i in range(len(left))]
    pick = lambda cols: sum((F.when(o, F.bit_count(c)).otherwise(0) for o, c in zip(on, cols)), F.lit(0)).cast("int")
    return pick([x.bitwiseAND(y) for x, y in zip(left, right)]), pick(left), pick(right)


def dice(h: Column, a: Column, b: Column) -> Column:
    """2h / (a + b); 0 for two empty filters."""
    return F.when(a + b > 0, 2.0 * h / (a + b)).otherwise(F.lit(0.0))


def dice10k(h: Column, a: Column, b: Column) -> Column:
    """The same from 0 to 10,000, rounded down, in whole numbers."""
    return F.when(a + b > 0, F.floor(F.lit(20000) * h / (a + b)).cast("long")).otherwise(F.lit(0).cast("long"))


def bit_pairs(word: Column) -> Column:
    """Adjacent positions both set."""
    return word.bitwiseAND(F.shiftright(word, 1))


def dice_bitgram(left: Sequence[Column], right: Sequence[Column]) -> Column:
    """Dice over adjacent pairs of set bits."""
    x, y = [bit_pairs(w) for w in left], [bit_pairs(w) for w in right]
    return dice(common(x, y), ones(x), ones(y))


def dice_text(x: Column, y: Column) -> Column:
    """Dice over distinct raw bigrams, without a filter."""
    p, q = ngrams(x), ngrams(y)
    return dice(F.size(F.array_intersect(p, q)), F.size(p), F.size(q))


def field_dice(left: Sequence[Column], right: Sequence[Column]) -> Column:
    """Dice of each field."""
    return F.array(*(dice(common([x], [y]), ones([x]), ones([y])) for x, y in zip(left, right)))


def weighted_dice(left: Sequence[Column], right: Sequence[Column], weights: Sequence[float]) -> Column:
    """Weighted mean of the fields' Dice."""
    total = sum(weights)
    return sum((dice(common([x], [y]), ones([x]), ones([y])) * (w / total) for x, y, w in zip(left, right, weights)), F.lit(0.0))


def rounded(x: Column, digits: int) -> Column:
    """A similarity to so many digits, in floating point: ``F.round`` makes a decimal number of every value, which costs
    more than all else that is done for a pair."""
    return F.floor(x * 10.0**digits + 0.5) / 10.0**digits


def measure(name: str, h: Column, a: Column, b: Column) -> Column:
    """Other measures of the same counts: jaccard, overlap, cosine, hamming."""
    forms = {
        "dice": lambda: dice(h, a, b),
        "jaccard": lambda: F.when(a + b - h > 0, h / (a + b - h)).otherwise(0.0),
        "overlap": lambda: F.when(F.least(a, b) > 0, h / F.least(a, b)).otherwise(0.0),
        "cosine": lambda: F.when(a * b > 0, h / F.sqrt((a * b).cast("double"))).otherwise(0.0),
        "hamming": lambda: (a + b - 2 * h).cast("double"),
    }
    return forms[name]()


def edit(x: Column, y: Column) -> Column:
    """1 - edit distance over the longer length; 1 for two empty texts."""
    longest = F.greatest(F.length(x), F.length(y))
    return F.when(longest > 0, 1.0 - F.levenshtein(x, y) / longest).otherwise(F.lit(1.0))
