"""Decisions on pairs: bands, cuts, sweeps, review samples.  Whole numbers only, so ties are exact."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

LOW, HIGH = 9000, 9600


def reaches(h: Column, a: Column, b: Column, cut: int) -> Column:
    """Score of ``cut`` or more; never true for two empty filters."""
    return (20000 * h >= cut * (a + b)) & (a + b > 0)


def above(h: Column, a: Column, b: Column, cut: int) -> Column:
    return 20000 * h > cut * (a + b)


def classify(h: Column, a: Column, b: Column, lo: int = LOW, hi: int | None = HIGH) -> Column:
    """match above ``hi``, undecided from ``lo`` to ``hi``, else non-match; with ``hi`` None one cut at ``lo``."""
    if hi is None:
        return F.when(reaches(h, a, b, lo), "match").otherwise("non-match")
    return F.when(above(h, a, b, hi), "match").when(reaches(h, a, b, lo), "undecided").otherwise("non-match")


def sweep(pairs: DataFrame, n_true: int, cuts: Sequence[int]) -> DataFrame:
    """cut, pairs, tp, fp, fn for each cut; ``pairs`` has score and is_true.  One aggregate on scores, then sums."""
    hist = pairs.groupBy("score").agg(F.count("*").alias("n"), F.sum(F.col("is_true").cast("long")).alias("t"))  # 10,001 rows at most
    at = pairs.sparkSession.createDataFrame([(int(c),) for c in cuts], "cut long")
    got = at.join(F.broadcast(hist), F.col("score") >= F.col("cut"), "left").groupBy("cut").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("pairs"), F.coalesce(F.sum("t"), F.lit(0)).alias("tp"))
    return got.select("cut", "pairs", "tp", (F.col("pairs") - F.col("tp")).alias("fp"), (F.lit(n_true) - F.col("tp")).alias("fn"))


def review_sample(pairs: DataFrame, n_per_band: int = 10, lo: int = LOW, hi: int = HIGH, width: int = 100, seed: str = "r") -> DataFrame:
    """Undecided pairs for review, up to ``n_per_band`` from each band of scores, chosen by hash."""
    inside = pairs.where(F.col("class") == "undecided").withColumn("band", F.floor((F.col("score") - lo) / width).cast("int"))
    order = F.md5(F.concat_ws(":", F.lit(seed), "id_l", "id_r"))
    ranked = inside.withColumn("_r", F.row_number().over(W.partitionBy("band").orderBy(order, "id_l", "id_r")))
    return ranked.where(F.col("_r") <= n_per_band).drop("_r")
