"""Joins that the planner has no operator for: as-of, within days, numeric range, salted."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, take: Sequence[str]) -> DataFrame:
    """Each left row with the latest right row of its key at or before its time: one union, one sort, no join."""
    l = left.select("*", *(F.lit(None).cast(right.schema[c].dataType).alias(f"_t_{c}") for c in take), F.lit(1).alias("_side"))
    r = right.select(key, at, *(F.col(c).alias(f"_t_{c}") for c in take), F.lit(0).alias("_side"))
    w = W.partitionBy(key).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, 0)
    both = l.unionByName(r, allowMissingColumns=True)
    out = both.withColumns({c: F.last(f"_t_{c}", ignorenulls=True).over(w) for c in take})
    return out.where("_side = 1").drop("_side", *(f"_t_{c}" for c in take))


def within_days(left: DataFrame, right: DataFrame, key: str, at: str, days: int) -> DataFrame:
    """Pairs of one key at most ``days`` apart: equality on a bucket of days, the right side in three, then the rest."""
    cell = F.floor(F.datediff(F.col(at), F.lit("1970-01-01").cast("date")) / (days + 1)).cast("int")
    l = left.withColumn("_cell", cell).withColumnRenamed(at, "_at_l")
    r = right.withColumn("_cell", F.explode(F.array(cell - 1, cell, cell + 1))).withColumnRenamed(at, "_at_r")
    return l.join(r, [key, "_cell"]).where(F.abs(F.datediff("_at_l", "_at_r")) <= days).drop("_cell")


def range_join(left: DataFrame, right: DataFrame, l_value: str, r_value: str, width: float) -> DataFrame:
    """Pairs whose values differ by at most ``width``, by equality on cells of that width."""
    l = left.withColumn("_cell", F.floor(F.col(l_value) / width))
    r = right.withColumn("_cell", F.explode(F.array(*(F.floor(F.col(r_value) / width) + i for i in (-1, 0, 1)))))
    return l.join(r, "_cell").where(F.abs(F.col(l_value) - F.col(r_value)) <= width).drop("_cell")


def salted_join(large: DataFrame, small: DataFrame, l_key: str, r_key: str, salts: int) -> DataFrame:
    """An equality join whose hot keys are dealt over ``salts`` tasks: the large side by hash, the small side copied."""
    l = large.withColumn("_salt", F.pmod(F.xxhash64(*large.columns[:4]), F.lit(salts)).cast("int"))
    r = small.withColumn("_salt", F.explode(F.array(*(F.lit(i) for i in range(salts)))))
    return l.join(r, (F.col(l_key) == F.col(r_key)) & (l["_salt"] == r["_salt"])).drop("_salt")
