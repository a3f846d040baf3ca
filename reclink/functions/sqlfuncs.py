"""Functions for SQL: ``dice10k``, ``bloom_word`` and a table function of n-grams."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import bloom


@F.udtf(returnType="gram string")
class Ngrams:
    """One row per n-gram of a text."""

    def eval(self, text: str, n: int):
        for i in range(len(text or "") - n + 1):
            yield (text[i : i + n],)


def register(spark: SparkSession, width: int = 50, k: int = 2) -> None:
    """Register the functions as temporary ones of the session; the first is plain SQL and stays in the plan."""
    spark.sql("create or replace temporary function dice10k(h int, a int, b int) returns bigint return if(a + b > 0, (20000L * h) div (a + b), 0L)")
    table = bloom.masks(width, k)
    letters = {c: i for i, c in enumerate(bloom.ALPHABET)}

    def word(texts):
        def one(t):
            out = 0
            for x, y in zip(t or "", (t or "")[1:]):
                if x in letters and y in letters:
                    out |= table[letters[x] * len(letters) + letters[y]]
            return out

        return texts.map(one)

    spark.udf.register("bloom_word", F.pandas_udf(word, "long"))
    spark.udtf.register("ngrams", Ngrams)
