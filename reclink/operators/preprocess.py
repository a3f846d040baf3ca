"""From a source's rows to filters in one call: standardise, fill, drop duplicates, name blocks, encode, drop identity."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reclink.functions import bloom, standardize
from reclink.functions.bloom import BloomSpec
from reclink.functions.standardize import FieldMap


def standardised(df: DataFrame, fields: FieldMap, spec: BloomSpec, row_id: str, dates: Sequence[str] = (), keep: Sequence[str] = ()) -> DataFrame:
    """id, the spec's fields in canonical form ('' where missing), ``keep`` and known: a bit per field that is not missing."""
    mapped = fields.apply(df, F.col(row_id).alias("id"), *keep)
    clean = {f: F.coalesce(standardize.date(F.col(f)) if f in dates else standardize.text(F.col(f)), F.lit("")) for f, _ in spec.fields}
    known = sum((F.when(F.col(f) != "", F.lit(1 << i)).otherwise(F.lit(0)) for i, f in enumerate(clean)), F.lit(0))
    return mapped.select("id", *(c.alias(f) for f, c in clean.items()), *keep).withColumn("known", known.cast("int"))


def preprocess(
    df: DataFrame,
    fields: FieldMap,
    spec: BloomSpec,
    row_id: str,
    secret: str,
    block: str | None = "city",
    defaults: Mapping[str, str] | None = None,
    dates: Sequence[str] = (),
    dedupe: Sequence[str] | None = None,
    tokens: Mapping[str, Column] | None = None,
    keep: Sequence[str] = (),
) -> DataFrame:
    """id, block, words, has, ones, ``tokens`` and ``keep``: what linkage may see of a source, and nothing else.

    ``fields`` names the source's columns, ``dates`` those of them that are dates, ``defaults`` what missing values become
    before they are encoded (``has`` tells that they were missing), ``dedupe`` the fields whose equal rows are one (the
    smallest id stays).  The block and ``tokens`` (further keys, over the canonical fields) pass only as digests under
    ``secret``, null where missing.  One narrow stage; one shuffle more with ``dedupe``.
    """
    rows = standardised(df, fields, spec, row_id, dates, keep)
    if dedupe is not None:
        rows = standardize.dedupe(rows, dedupe, [F.asc("id")])
    rows = rows.withColumns({"_block": F.nullif(F.col(block), F.lit("")) if block else F.lit(None).cast("string"), **{t: bloom.token(F.nullif(c, F.lit("")), secret) for t, c in (tokens or {}).items()}})
    if defaults:
        rows = standardize.fill_missing(rows, defaults)
    passed = ["known", *(tokens or {}), *keep]
    out = bloom.anonymise(rows.withColumnRenamed("_block", "_key"), spec, "id", F.col("_key"), secret, passed)
    return out.drop("has").withColumnRenamed("known", "has")
