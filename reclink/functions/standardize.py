"""Standardising fields: text, dates, missing values, duplicates, abbreviations, field maps."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: Accented letters and the letters they become.
ACCENTED = "àáâãäåāçćčèéêëēìíîïīñńòóôõöøōùúûüūýÿžÀÁÂÃÄÅĀÇĆČÈÉÊËĒÌÍÎÏĪÑŃÒÓÔÕÖØŌÙÚÛÜŪÝŸŽ"
PLAIN = "aaaaaaaccceeeeeiiiiinnooooooouuuuuyyzAAAAAAACCCEEEEEIIIIINNOOOOOOOUUUUUYYZ"


def text(c: Column, accents: bool = True, punct: bool = True) -> Column:
    """Upper case; accents and punctuation removed; blanks squeezed and trimmed.  Null stays null."""
    if accents:
        c = F.translate(F.replace(c, F.lit("ß"), F.lit("ss")), ACCENTED, PLAIN)
    c = F.upper(c)
    if punct:
        c = F.trim(F.regexp_replace(c, "[^A-Z0-9]+", " "))
    return c


def records(df: DataFrame, fields: Sequence[str]) -> DataFrame:
    """All ``fields`` standardised in one projection."""
    return df.withColumns({f: text(F.col(f)) for f in fields})


def fill_missing(df: DataFrame, defaults: Mapping[str, str]) -> DataFrame:
    """Null and blank values become the field's default."""
    return df.withColumns({f: F.coalesce(F.nullif(F.trim(F.col(f)), F.lit("")), F.lit(d)) for f, d in defaults.items()})


def date(c: Column, formats: Sequence[str] = ("yyyyMMdd", "yyyy-MM-dd", "dd/MM/yyyy")) -> Column:
    """A date in any of ``formats`` as YYYYMMDD; null where none fits."""
    return F.date_format(F.coalesce(*(F.try_to_timestamp(c, F.lit(f)) for f in formats)), "yyyyMMdd")


def dedupe(df: DataFrame, keys: Sequence[str], order: Sequence[Column] | None = None) -> DataFrame:
    """One row per key: any, or the first by ``order``."""
    if order is None:
        return df.dropDuplicates(list(keys))
    ranked = df.withColumn("_rank", F.row_number().over(W.partitionBy(*keys).orderBy(*order)))
    return ranked.where("_rank = 1").drop("_rank")


#: Name particles that are left out and street words that are written out.
PARTICLES = ("DA", "DAS", "DE", "DO", "DOS", "E")
STREETS = {"R": "RUA", "AV": "AVENIDA", "TV": "TRAVESSA", "PC": "PRACA", "EST": "ESTRADA"}


def abbreviation(c: Column, particles: Sequence[str] = PARTICLES, expand: Mapping[str, str] | None = None, initials: bool = True) -> Column:
    """A standardised name without particles, with known short words written out and, if asked, inner names cut to
    their initials, so that full and abbreviated spellings meet."""
    words = F.filter(F.split(c, " "), lambda w: ~w.isin(*particles))
    if expand:
        table = F.create_map(*(F.lit(x) for kv in expand.items() for x in kv))
        words = F.transform(words, lambda w: F.coalesce(F.try_element_at(table, w), w))
    if initials:
        n = F.size(words)
        words = F.transform(words, lambda w, i: F.when((i > 0) & (i < n - 1), F.substring(w, 1, 1)).otherwise(w))
    return F.array_join(words, " ")


class FieldMap:
    """How a source names the fields of the common schema."""

    def __init__(self, **source_of: str):
        self.source_of = source_of

    def apply(self, df: DataFrame, *others: str | Column) -> DataFrame:
        """Common fields under common names, and ``others`` as they are."""
        return df.select(*(F.col(s).alias(c) for c, s in self.source_of.items()), *others)
