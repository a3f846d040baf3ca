"""A corpus pipeline: quality, language, near-duplicates, secrets, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next
stage's ``docs``; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from reclink.llm import base, langid, neardup, packing, quality, secrets

#: A document goes if its quality is less likely than this.
REJECT_QUALITY = 0.5
#: A document goes if it has no letters or its language's posterior is below this.
REJECT_LANGUAGE = 0.5


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier, trained on the given labels, accepts; rows and columns as they are.

    A null or empty text is judged by the classifier's bias alone; repeated rows are judged each; columns of any name
    pass; an empty table gives no rows.
    """
    return quality.accepted(docs, quality.train(docs, base.table(spark, sf_dir, "labels")), REJECT_QUALITY)


def keep_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has a language the model, trained on their ``lang``, knows; rows and columns as they are.

    A null text, or one without a letter, goes; with no ``lang`` to learn from no language is known and all go; repeated
    rows are judged each; columns of any name pass; an empty table gives no rows.
    """
    return langid.known(docs, langid.train(docs), REJECT_LANGUAGE)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates: five-word shingles at a similarity of 0.8 or more.

    The smallest id stays.  Rows that repeat an id and a text are one; a row without an id stays unless it repeats
    another or is linked to one with an id; null and blank texts are linked with nothing; columns of any name pass; an
    empty table gives no rows.
    """
    return neardup.unique(docs)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with live-looking secrets replaced by a mark.

    A null text stays null; repeated rows are masked alike; columns of any name pass; an empty table gives no rows.
    """
    return secrets.redact(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents as token pieces in sequences of at most 2,048.

    A null or empty text is its terminating id; longer documents are cut into pieces; repeated rows are documents of
    their own; other columns do not pass; an empty table gives no rows.
    """
    return packing.pack(docs)


STAGES = [("quality", keep_quality), ("language", keep_language), ("neardup", drop_copies), ("secrets", mask_secrets), ("packing", pack)]

#: Trained models and a tokenizer are not expressible in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = base.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = base.materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
