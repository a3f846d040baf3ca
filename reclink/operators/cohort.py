"""Cohorts and outcome marts: selection, eligibility, renewal, recovery of linked rows, incidence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def select(admissions: DataFrame, year: int, diagnosis: str) -> DataFrame:
    """Admissions of one year and primary diagnosis; the range on the date reaches the scan."""
    lo, hi = F.lit(f"{year}-01-01").cast("date"), F.lit(f"{year + 1}-01-01").cast("date")
    return admissions.where((F.col("admitted_on") >= lo) & (F.col("admitted_on") < hi) & (F.col("diagnosis") == diagnosis))


def eligible(registry: DataFrame, wage: float) -> DataFrame:
    """registry with family_income, per_person and eligible: below half a wage each or three wages in all."""
    home = W.partitionBy("household_id")
    out = registry.withColumn("family_income", F.sum("income").over(home)).withColumn("per_person", F.col("family_income") / F.count("*").over(home))
    return out.withColumn("eligible", F.coalesce((F.col("per_person") < wage / 2) | (F.col("family_income") < 3 * wage), F.lit(False)))


def current(registry: DataFrame, at: Column, months: int = 24) -> DataFrame:
    """The latest enrolment of each person that is valid at a date: made by then and renewed within ``months``."""
    valid = registry.where((F.col("enrolled") <= at) & (F.add_months("enrolled", months) > at))
    return valid.withColumn("_r", F.row_number().over(W.partitionBy("person_id").orderBy(F.desc("enrolled")))).where("_r = 1").drop("_r")


def recover(pairs: DataFrame, left: DataFrame, right: DataFrame, left_id: str, right_id: str, prefix: str = "r_") -> DataFrame:
    """Original rows of both sides of each link; the right side's columns carry a prefix."""
    named = right.select(*(F.col(c).alias(f"{prefix}{c}") for c in right.columns))
    return pairs.join(left, pairs["id_l"] == left[left_id]).join(named, pairs["id_r"] == named[f"{prefix}{right_id}"])


def mart(admissions: DataFrame, pairs: DataFrame, registry: DataFrame) -> DataFrame:
    """Every admission, with socio-economic columns where it is linked."""
    linked = pairs.select(F.col("id_r").alias("admission_id"), F.col("id_l").alias("person_id"))
    return admissions.join(linked, "admission_id", "left").join(registry, "person_id", "left")


def flag_beneficiary(rows: DataFrame, payments: DataFrame, year: int) -> DataFrame:
    """rows with ``beneficiary``: their shared number was paid in that year."""
    paid = payments.where(F.col("year") == year).select("nis").distinct().withColumn("beneficiary", F.lit(True))
    return rows.join(paid, "nis", "left").withColumn("beneficiary", F.coalesce("beneficiary", F.lit(False)))


def incidence(people: DataFrame, by: list[str], case: str = "is_case") -> DataFrame:
    """by, persons, cases, per_100k for every combination of ``by`` and all subtotals."""
    out = people.cube(*by).agg(F.count("*").alias("persons"), F.sum(F.col(case).cast("long")).alias("cases"))
    return out.withColumn("per_100k", F.col("cases") * 100000.0 / F.col("persons"))
