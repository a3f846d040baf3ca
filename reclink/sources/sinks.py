"""Writing links and marts."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write_pairs(pairs: DataFrame, path: str) -> None:
    """Links as Parquet, a folder per class; ids and scores only."""
    pairs.select("id_l", "id_r", "score", "class").write.mode("overwrite").partitionBy("class").parquet(path)


def write_mart(rows: DataFrame, path: str, by: str) -> None:
    rows.write.mode("overwrite").partitionBy(by).parquet(path)
