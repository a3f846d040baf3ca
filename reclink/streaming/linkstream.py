"""Streams of admissions: linked against a static registry, windowed, deduplicated, joined, kept as state."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reclink.functions import decision, similarity
from reclink.functions.bloom import BloomSpec


def read_events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A stream of the event files of a folder, with the schema of the first."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def link(stream: DataFrame, registry: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW) -> DataFrame:
    """Each arriving filter row scored against the static registry of its block."""
    h = similarity.common([F.col(f"l.{w}") for w in spec.words], [F.col(f"r.{w}") for w in spec.words])
    pairs = stream.alias("r").join(registry.alias("l"), (F.col("l.block") == F.col("r.block")) & decision.reaches(h, F.col("l.ones"), F.col("r.ones"), lo))
    return pairs.select(F.col("l.id").alias("id_l"), F.col("r.id").alias("id_r"), similarity.dice10k(h, F.col("l.ones"), F.col("r.ones")).alias("score"))


def windows(events: DataFrame, length: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Counts per event type in tumbling or sliding windows; rows later than ``late`` are dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "user_id", "n")


def once(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once, however often it arrives within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def paired(left: DataFrame, right: DataFrame, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Two streams joined on the person within a time bound."""
    l = left.withWatermark("ts", late).select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.col("event_id").alias("a"))
    r = right.withWatermark("ts", late).select("user_id", "ts", F.col("event_id").alias("b"))
    return l.join(r, F.expr(f"u = user_id and ts between t and t + interval {within}")).select("a", "b")


def running_registry(events: DataFrame) -> DataFrame:
    """user_id, n, last: a count and latest time per person, kept as state from batch to batch."""

    def update(key: tuple[Any], parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, last = state.get if state.exists else (0, pd.Timestamp.min.value)
        for p in parts:
            n += len(p)
            last = max(last, int(p["ts"].max().value))
        state.update((n, last))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last": [pd.Timestamp(last)]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, last timestamp", "n long, last long", "update", "NoTimeout")


#: State is kept outside the heap, so that what a stream remembers is bounded by disk.
STATE = ("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")


def run_to_table(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and give its result from the files it was written to: no row goes to the driver.
    In complete mode the last batch is the result, in others all batches are."""
    spark, written = df.sparkSession, []

    def write(batch: DataFrame, number: int) -> None:
        at = f"{path}/batch={number}"
        batch.write.mode("overwrite").parquet(at)
        written.append(at)

    before = spark.conf.get(STATE[0], None)
    spark.conf.set(*STATE)
    try:
        q = df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.unset(STATE[0]) if before is None else spark.conf.set(STATE[0], before)
    last = written[-1:] if mode == "complete" else list(dict.fromkeys(written))
    return spark.read.schema(df.schema).parquet(*last) if last else spark.createDataFrame([], df.schema)


def run_to_mart(df: DataFrame, path: str, checkpoint: str) -> None:
    """An idempotent sink: each batch replaces the folder that carries its number."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    q = df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
