"""Bigram Bloom filters: fields as fixed-width words, records as a few longs.

A field's distinct bigrams each set ``k`` positions of a word.  Over the closed alphabet of standardised text the masks
of all bigrams are computed once and looked up by position in a literal array; open alphabets hash each bigram in the
plan.  A word holds up to ``MAX_WIDTH`` bits, so that it stays a positive long.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Sequence
from dataclasses import dataclass
from functools import lru_cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_WIDTH = 62
ALPHABET = " 0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"

#: Widths of name, birth and city of the nine filter layouts that are compared.
DISTRIBUTIONS = ((20, 20, 20), (30, 30, 30), (40, 40, 40), (50, 50, 50), (50, 50, 40), (50, 40, 40), (50, 40, 30), (50, 30, 30), (50, 40, 20))


def ngrams(c: Column, n: int = 2, pad: bool = False, distinct: bool = True) -> Column:
    """The n-grams of a text; none if it is shorter than n."""
    if pad:
        edge = F.lit(" " * (n - 1))
        c = F.concat(edge, c, edge)
    grams = F.when(F.length(c) >= n, F.transform(F.sequence(F.lit(1), F.length(c) - (n - 1)), lambda i: F.substr(c, i, F.lit(n)))).otherwise(F.array().cast("array<string>"))
    return F.array_distinct(grams) if distinct else grams


def _digest(part: int, gram: str, key: str) -> int:
    """The first 32 bits of a digest of a bigram; keyed by a secret if one is given."""
    own = f"{part}:{gram}"
    hexed = hashlib.sha256((key + own).encode()).hexdigest() if key else hashlib.md5(own.encode()).hexdigest()
    return int(hexed[:8], 16)


def _positions(gram: str, width: int, k: int, key: str, scheme: str) -> set[int]:
    if scheme == "simple":  # one mix of the two code points, spread by a step per hash
        mixed = ord(gram[0]) * 31 + ord(gram[1])
        return {(mixed * (i + 1) + 7 * i) % width for i in range(k)}
    if scheme == "independent":
        return {_digest(i + 1, gram, key) % width for i in range(k)}
    if scheme != "double":
        raise ValueError(f"unknown hash scheme {scheme}")
    a, b = _digest(1, gram, key), _digest(2, gram, key)
    return {(a + i * b) % width for i in range(k)}


def masks(width: int, k: int = 2, key: str = "", scheme: str = "double") -> list[int]:
    """The mask of every bigram over ``ALPHABET``, in order."""
    return [sum(1 << p for p in _positions(x + y, width, k, key, scheme)) for x in ALPHABET for y in ALPHABET]


@lru_cache(maxsize=256)
def _table(width: int, k: int, key: str, scheme: str) -> str:
    """The masks as one SQL array of literals: parsed at once and folded into a constant of the plan.  A row and a column
    of zeros come first, for characters beyond the alphabet: bigrams that hold one set nothing."""
    n, flat = len(ALPHABET), masks(width, k, key, scheme)
    rows = [[0] * (n + 1), *([0, *flat[i * n : (i + 1) * n]] for i in range(n))]
    return "array(" + ", ".join(f"{m}L" for row in rows for m in row) + ")"


def encode(c: Column, width: int, k: int = 2, key: str = "", scheme: str = "double") -> Column:
    """The filter word of a standardised text (null: no bits).  Bigrams with a character beyond ``ALPHABET`` set no bits;
    texts of open alphabets are for ``encode_open``."""
    if not 0 < width <= MAX_WIDTH:
        raise ValueError(f"a word has 1 to {MAX_WIDTH} bits; use more fields for more")
    table = F.expr(_table(width, k, key, scheme))
    c = F.coalesce(c, F.lit(""))
    letter = lambda i: F.instr(F.lit(ALPHABET), F.substr(c, i, F.lit(1)))
    at = lambda i: letter(i) * (len(ALPHABET) + 1) + letter(i + 1) + 1
    word = F.aggregate(F.sequence(F.lit(1), F.length(c) - 1), F.lit(0).cast("long"), lambda acc, i: acc.bitwiseOR(F.element_at(table, at(i))))
    return F.when(F.length(c) >= 2, word).otherwise(F.lit(0).cast("long"))


def encode_open(c: Column, width: int, k: int = 2, key: str = "", scheme: str = "double") -> Column:
    """The same word for any alphabet: each bigram is hashed in the plan."""
    if scheme not in ("double", "independent", "simple"):
        raise ValueError(f"unknown hash scheme {scheme}")

    def number(part: int, g: Column) -> Column:
        own = F.concat(F.lit(f"{key}{part}:"), g)
        return F.conv(F.substring(F.sha2(own, 256) if key else F.md5(own), 1, 8), 16, 10).cast("long")

    def spots(g: Column) -> Column:
        if scheme == "simple":
            mixed = (F.ascii(g) * 31 + F.ascii(F.substring(g, 2, 1))).cast("long")
            return F.array(*(F.pmod(mixed * (i + 1) + 7 * i, F.lit(width)) for i in range(k)))
        if scheme == "independent":
            return F.array(*(F.pmod(number(i + 1, g), F.lit(width)) for i in range(k)))
        return F.array(*(F.pmod(number(1, g) + i * number(2, g), F.lit(width)) for i in range(k)))

    grams = ngrams(F.coalesce(c, F.lit("")))
    places = F.array_distinct(F.flatten(F.transform(grams, spots)))
    return F.aggregate(places, F.lit(0).cast("long"), lambda acc, p: acc + F.expr("1L") * F.pow(F.lit(2.0), p).cast("long"))


@dataclass(frozen=True)
class BloomSpec:
    """Fields with their widths, hash count, secret and hash scheme."""

    fields: tuple[tuple[str, int], ...] = (("name", 50), ("birth", 40), ("city", 20))
    k: int = 2
    key: str = ""
    scheme: str = "double"

    @property
    def words(self) -> list[str]:
        return [f"w_{f}" for f, _ in self.fields]


def encode_record(df: DataFrame, spec: BloomSpec = BloomSpec(), keep: Sequence[str] = ()) -> DataFrame:
    """``keep`` columns, one word per field, ``ones`` (bits set) and ``has`` (bit per field that is not missing)."""
    words = [encode(F.col(f), w, spec.k, spec.key, spec.scheme).alias(f"w_{f}") for f, w in spec.fields]
    has = sum((F.when(F.coalesce(F.col(f), F.lit("")) != "", F.lit(1 << i)).otherwise(F.lit(0)) for i, (f, _) in enumerate(spec.fields)), F.lit(0))
    out = df.select(*keep, *words, has.cast("int").alias("has"))
    return out.withColumn("ones", sum((F.bit_count(w) for w in spec.words), F.lit(0)).cast("int"))


def token(block: Column, secret: str) -> Column:
    """A block's name that tells nothing without the secret; null stays null."""
    if not secret:
        raise ValueError("a block's token needs a secret: a digest of a public name alone can be looked up")
    return F.sha2(F.concat(F.lit(secret), block), 256)


def anonymise(df: DataFrame, spec: BloomSpec, row_id: str, block: Column | None, secret: str, keep: Sequence[str] = ()) -> DataFrame:
    """Only the row's number, its block's token and its filter: identifying columns do not pass, but for those named in
    ``keep``, which are not to identify anyone."""
    named = token(block, secret) if block is not None else F.lit(None).cast("string")
    return encode_record(df.withColumn("_block", named), spec, [row_id, "_block", *keep]).withColumnRenamed("_block", "block")


def might_contain(word: Column, probe: Column) -> Column:
    """True if all bits of ``probe`` are set: never false for a member."""
    return word.bitwiseAND(probe) == probe


def to_bits(df: DataFrame, spec: BloomSpec) -> DataFrame:
    """One text line of 0 and 1 per record, the lowest position of a field last."""
    return df.withColumn("bits", F.concat(*(F.lpad(F.bin(F.col(f"w_{f}")), w, "0") for f, w in spec.fields)))


def from_bits(df: DataFrame, spec: BloomSpec) -> DataFrame:
    """Words parsed from ``bits`` lines."""
    at, cols = 1, {}
    for f, w in spec.fields:
        cols[f"w_{f}"] = F.conv(F.substring("bits", at, w), 2, 10).cast("long")
        at += w
    return df.withColumns(cols)


def fill_stats(df: DataFrame, spec: BloomSpec) -> DataFrame:
    """field, mean bits set, share of the width, expected share of false positives."""
    one = df.agg(*(F.avg(F.bit_count(f"w_{f}")).alias(f) for f, _ in spec.fields))
    rows = F.array(*(F.struct(F.lit(f).alias("field"), F.lit(w).alias("width"), F.col(f).alias("mean_ones")) for f, w in spec.fields))
    out = one.select(F.explode(rows).alias("r")).select("r.*")
    return out.withColumn("fill", F.col("mean_ones") / F.col("width")).withColumn("expected_fp", F.pow(F.col("fill"), F.lit(spec.k)))


def suggest_width(n_elements: int, p: float) -> tuple[int, int]:
    """Bits and hash count that hold ``n_elements`` with a share ``p`` of false positives."""
    bits = math.ceil(-n_elements * math.log(p) / math.log(2) ** 2)
    return bits, max(1, round(bits / n_elements * math.log(2)))


def width_for(n: Column, p: Column) -> tuple[Column, Column]:
    """``suggest_width`` of columns; ``n`` is 1 or more."""
    bits = F.ceil(-n * F.ln(p) / math.log(2) ** 2)
    return bits.cast("long"), F.greatest(F.lit(1), F.round(bits / n * math.log(2))).cast("long")
