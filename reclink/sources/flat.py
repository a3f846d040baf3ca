"""Flat files: ';'-separated records and lines of bits."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from reclink.functions.bloom import BloomSpec, from_bits


def read_flat(spark: SparkSession, path: str, columns: list[str], sep: str = ";", corrupt: str = "_corrupt") -> DataFrame:
    """Headerless records, all strings by position; damaged lines keep their text in ``corrupt``."""
    schema = StructType([StructField(c, StringType()) for c in [*columns, corrupt]])
    return spark.read.csv(path, sep=sep, schema=schema, mode="PERMISSIVE", columnNameOfCorruptRecord=corrupt, enforceSchema=True)


def write_flat(df: DataFrame, path: str, sep: str = ";") -> None:
    df.write.mode("overwrite").csv(path, sep=sep, header=False)


def read_bits(spark: SparkSession, path: str, spec: BloomSpec) -> DataFrame:
    """id and words parsed from lines of a fixed number of 0 and 1, each with its record's number in front."""
    parts = F.split("value", " ")
    return from_bits(spark.read.text(path).select(parts[0].cast("long").alias("id"), parts[1].alias("bits")), spec)


def write_bits(df: DataFrame, path: str) -> None:
    df.select(F.concat_ws(" ", F.col("id").cast("string"), "bits").alias("value")).write.mode("overwrite").text(path)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
