"""Quality of attributes: missing and mis-filled values, discrimination, coexistence, selection."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def _unpivot(row: DataFrame, fields: Sequence[str], parts: Sequence[str]) -> DataFrame:
    listed = F.array(*(F.struct(F.lit(f).alias("attribute"), *(F.col(f"{p}_{f}").alias(p) for p in parts)) for f in fields))
    return row.select(F.explode(listed).alias("r")).select("r.*")


def missing_profile(df: DataFrame, fields: Sequence[str], blanks: Sequence[str] = ("",), defaults: Mapping[str, str] | None = None) -> DataFrame:
    """attribute, n, n_missing, pct: null, blank or default values, all attributes in one scan."""
    aggs = []
    for f in fields:
        c = F.trim(F.col(f).cast("string"))
        bad = [*blanks, *([defaults[f]] if defaults and f in defaults else [])]
        aggs += [F.count("*").alias(f"n_{f}"), F.count_if(c.isNull() | c.isin(*bad)).alias(f"n_missing_{f}")]
    out = _unpivot(df.agg(*aggs), fields, ("n", "n_missing"))
    return out.withColumn("pct", F.when(F.col("n") > 0, 100.0 * F.col("n_missing") / F.col("n")))


def misfilled(df: DataFrame, rules: Mapping[str, Column]) -> DataFrame:
    """attribute (the rule's name), n_misfilled: rows for which the rule is false or unknown."""
    row = df.agg(*(F.count_if(~F.coalesce(ok, F.lit(False))).alias(f"n_misfilled_{r}") for r, ok in rules.items()))
    return _unpivot(row, list(rules), ("n_misfilled",))


def discrimination(df: DataFrame, fields: Sequence[str], exact: bool = True) -> DataFrame:
    """attribute, ndv, entropy (bits), max_share over known values.

    Exact: each field is one hash aggregate of (attribute, value), summed up per attribute.  Otherwise ``ndv`` comes from
    a sketch in one scan and the other two are left out.
    """
    if not exact:
        return _unpivot(df.agg(*(F.approx_count_distinct(f).alias(f"ndv_{f}") for f in fields)), fields, ("ndv",))
    long = df.select(F.explode(F.array(*(F.struct(F.lit(f).alias("attribute"), F.col(f).cast("string").alias("v")) for f in fields))).alias("x")).select("x.*").where("trim(v) <> ''")
    counts = long.groupBy("attribute", "v").agg(F.count("*").alias("c"))
    sums = counts.groupBy("attribute").agg(F.count("*").alias("ndv"), F.sum("c").alias("n"), F.sum(F.col("c") * F.log2("c")).alias("s"), F.max("c").alias("m"))
    return sums.select("attribute", "ndv", (F.log2("n") - F.col("s") / F.col("n")).alias("entropy"), (F.col("m") / F.col("n")).alias("max_share"))


def coexistence(sources: Mapping[str, DataFrame], maps: Mapping[str, Sequence[str]]) -> DataFrame:
    """attribute, source, filled, present for every attribute of any source: rows that hold a value, and whether any does.
    A source's attributes are counted in one scan; those it does not name have no values in it."""
    every = sorted({f for fields in maps.values() for f in fields})
    out = None
    for source, df in sources.items():
        own = df.select(*((F.col(f) if f in maps[source] else F.lit(None)).cast("string").alias(f) for f in every))
        filled = F.col("n") - F.col("n_missing")
        one = missing_profile(own, every).select("attribute", F.lit(source).alias("source"), filled.alias("filled"), (filled > 0).alias("present"))
        out = one if out is None else out.unionByName(one)
    return out


def select_fields(missing: DataFrame, discr: DataFrame, everywhere: Sequence[str], max_missing: float, min_ndv: int, allow: Sequence[str] = ()) -> DataFrame:
    """attribute, pct, ndv, chosen, place: attributes of all sources that are filled and discriminating, best first;
    ``allow`` overrides what the figures say."""
    both = missing.join(discr, "attribute", "left").where(F.col("attribute").isin(*everywhere))
    ok = ((F.col("pct") <= max_missing) & (F.coalesce("ndv", F.lit(0)) >= min_ndv)) | F.col("attribute").isin(*(allow or [""]))
    place = F.row_number().over(W.orderBy(F.desc("chosen"), F.desc_nulls_last("entropy"), "attribute"))  # a row per attribute
    return both.withColumn("chosen", ok).withColumn("place", place).select("attribute", "pct", "ndv", "chosen", "place")
