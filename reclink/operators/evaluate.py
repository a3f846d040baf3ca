"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable, Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocking


def prf(pairs: DataFrame, truth: DataFrame) -> DataFrame:
    """tp, fp, fn, precision, recall, f1 of distinct (id_l, id_r) against known pairs."""
    p = pairs.select("id_l", "id_r").distinct().withColumn("p", F.lit(1))
    t = truth.select("id_l", "id_r").distinct().withColumn("t", F.lit(1))
    n = p.join(t, ["id_l", "id_r"], "full").agg(
        F.count_if(F.col("p").isNotNull() & F.col("t").isNotNull()).alias("tp"), F.count_if(F.col("t").isNull()).alias("fp"), F.count_if(F.col("p").isNull()).alias("fn")
    )
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(0.0))
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return n.select("tp", "fp", "fn", ratio(tp, tp + fp).alias("precision"), ratio(tp, tp + fn).alias("recall"), ratio(2 * tp, 2 * tp + fp + fn).alias("f1"))


def sample_accuracy(pairs: DataFrame, truth: DataFrame, percent: int, seed: str = "s") -> DataFrame:
    """The same on a sample of right ids, chosen by hash."""
    chosen = lambda d: d.where(F.pmod(F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("id_r").cast("string"))), 1, 8), 16, 10).cast("long"), F.lit(100)) < percent)
    return prf(chosen(pairs), chosen(truth))


def blocking_quality(candidates: DataFrame, truth: DataFrame, n_left: int, n_right: int) -> DataFrame:
    """pairs, kept_truth, reduction, completeness, quality of a blocking's distinct (id_l, id_r)."""
    c = candidates.agg(F.count("*").alias("pairs"))
    k = candidates.join(truth, ["id_l", "id_r"]).agg(F.count("*").alias("kept"))
    t = truth.agg(F.count("*").alias("known"))
    one = c.crossJoin(k).crossJoin(t)  # one row each
    return one.select("pairs", "kept", (1 - F.col("pairs") / F.lit(float(n_left) * n_right)).alias("reduction"), F.when(F.col("known") > 0, F.col("kept") / F.col("known")).alias("completeness"), F.when(F.col("pairs") > 0, F.col("kept") / F.col("pairs")).alias("quality"))


def comparisons(left: DataFrame, right: DataFrame, key: str | None = None) -> DataFrame:
    """comparisons: pairs that a blocking compares, without making any."""
    if key is None:
        return left.agg(F.count("*").alias("m")).crossJoin(right.agg(F.count("*").alias("n"))).select((F.col("m") * F.col("n")).alias("comparisons"))
    return blocking.stats(left, right, key).agg(F.coalesce(F.sum("comparisons"), F.lit(0)).alias("comparisons"))


def match_counts(pairs: DataFrame) -> DataFrame:
    """pairs, left_records, right_records."""
    return pairs.agg(F.count("*").alias("pairs"), F.count_distinct("id_l").alias("left_records"), F.count_distinct("id_r").alias("right_records"))


def bands(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("class").agg(F.count("*").alias("pairs"))


def filter_loss(filtered: DataFrame, plain: DataFrame) -> DataFrame:
    """both, filter_only, plain_only: decisions with and without the filter."""
    f = filtered.select("id_l", "id_r").distinct().withColumn("f", F.lit(1))
    p = plain.select("id_l", "id_r").distinct().withColumn("p", F.lit(1))
    n = lambda c, name: F.count_if(c).alias(name)
    return f.join(p, ["id_l", "id_r"], "full").agg(n(F.col("f").isNotNull() & F.col("p").isNotNull(), "both"), n(F.col("p").isNull(), "filter_only"), n(F.col("f").isNull(), "plain_only"))


def timed(df: DataFrame) -> float:
    """Seconds that computing a DataFrame takes, without keeping it."""
    start = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def stage_times(stages: Mapping[str, Callable[[], DataFrame]]) -> dict[str, float]:
    """Seconds of each stage, forced on its own."""
    return {name: timed(make()) for name, make in stages.items()}


def rate(n_comparisons: int, seconds: float) -> float:
    return n_comparisons / seconds if seconds else 0.0


def scaling(seconds: Mapping[int, float]) -> dict[int, float]:
    """Speed-up over the smallest number of threads."""
    least = min(seconds)
    return {k: seconds[least] / v for k, v in seconds.items()}
