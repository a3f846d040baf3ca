"""Quality classifier: hashed word n-gram logistic regression, trained with follow-the-regularised-leader updates.

Method: a text is cut into words (runs of letters, of digits, of other signs).  Single words and pairs, and runs of up
to three word shapes (case, kind and length class of a word), are hashed into ``DIM`` weights; a text is the unit
vector of its damped counts, its score the logistic of a sparse dot product.  Weights come from per-coordinate
FTRL-proximal updates over a bounded sample of labelled rows (``TRAIN_ROWS`` by hash of the id), whose features, no
more than ``DIM`` a row, are what the driver gets; scoring covers all.

Edge cases: a null or empty text scores the bias alone; a very long text is scored whole; labels of null are ignored; a
document labelled twice trains twice; with no labels all scores are 0.5; repeated rows each give their row; an empty
table gives no rows; extra columns are ignored (``accepted`` hands them on, whatever their names).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import base
from .neardup import _BYTE, _powers, mix

BITS = 18
DIM = 1 << BITS
TRAIN_ROWS, EPOCHS = 8_000, 4
ALPHA, BETA, L1, L2 = 0.6, 1.0, 0.02, 0.02
THRESHOLD = 0.7

#: Byte classes: 0 space, 1 lower or beyond ASCII, 2 upper, 3 digit, 4 other.
_KIND = np.full(256, 4, dtype=np.int8)
_KIND[[9, 10, 11, 12, 13, 32]] = 0
_KIND[97:123] = 1
_KIND[128:] = 1
_KIND[65:91] = 2
_KIND[48:58] = 3
_RUN = np.array([0, 1, 1, 2, 3], dtype=np.int8)  # letters of either case run together
_LEVELS = np.array([0, 1, 2, 3, 4, 4, 5, 5, 6, 6, 6, 6, 7], dtype=np.int64)


def features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct weight positions of a text and their values, a unit vector; position 0 is the bias."""
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), dtype=np.uint8)
    bias = (np.zeros(1, dtype=np.int64), np.ones(1))
    if not len(raw):
        return bias
    kind = _KIND[raw]
    run = _RUN[kind]
    new = np.empty(len(raw), dtype=bool)
    new[0] = True
    new[1:] = run[1:] != run[:-1]
    starts = np.flatnonzero(new)
    lengths = np.diff(np.append(starts, len(raw)))
    place = np.arange(len(raw)) - np.repeat(starts, lengths)
    word = mix(np.add.reduceat(_BYTE[raw] * _powers(int(lengths.max()) + 1)[place], starts))
    uppers = np.add.reduceat((kind == 2).astype(np.int64), starts)
    full = run[starts] != 0
    word, uppers, lengths, first, sort = word[full], uppers[full], lengths[full], kind[starts][full], run[starts][full]
    if not len(word):
        return bias
    case = np.where(uppers == 0, 0, np.where(uppers == lengths, 1 + (lengths > 1), np.where((uppers == 1) & (first == 2), 3, 4)))
    shape = mix(((sort.astype(np.int64) * 8 + case) * 16 + _LEVELS[np.minimum(lengths, 12)]).astype(np.uint64) + np.uint64(1 << 40))
    step = np.uint64(0x9E3779B97F4A7C15)
    grams = [word, mix(word[:-1] * step + word[1:]), shape, mix(shape[:-1] * step + shape[1:]), mix((shape[:-2] * step + shape[1:-1]) * step + shape[2:])]
    at = np.concatenate([(g >> np.uint64(64 - BITS)).astype(np.int64) for g in grams])
    at, n = np.unique(at, return_counts=True)
    value = np.sqrt(n)
    value /= np.sqrt((value**2).sum())
    zero = at == 0
    return np.concatenate([bias[0], at[~zero]]), np.concatenate([bias[1], value[~zero] * 4])


class Ftrl:
    """Follow-the-regularised-leader, per coordinate."""

    def __init__(self, dim: int = DIM):
        self.z, self.n = np.zeros(dim), np.zeros(dim)

    def weights(self, at) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        w = -(z - np.sign(z) * L1) / ((BETA + np.sqrt(n)) / ALPHA + L2)
        return np.where(np.abs(z) <= L1, 0.0, w)

    def update(self, at: np.ndarray, value: np.ndarray, label: int) -> None:
        w = self.weights(at)
        g = (1 / (1 + np.exp(-np.clip(w @ value, -30, 30))) - label) * value
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / ALPHA * w
        self.n[at] = n + g * g


def train(docs: DataFrame, labels: DataFrame, max_rows: int = TRAIN_ROWS, epochs: int = EPOCHS) -> np.ndarray:
    """Weights learned from ``quality`` of labelled rows outside the held-out fold (crc32 of the id modulo 4 is 2)."""
    base.ship(docs.sparkSession)
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & base.is_train("doc_id", 4, 2)).select("doc_id", F.col("quality").cast("int").alias("quality"))
    fraction = min(1.0, max_rows / max(1, known.count()))
    known = known.where(base.hash_fraction("doc_id") < fraction)  # about max_rows rows, so it may be broadcast

    def run(batches):
        base.release()
        for b in batches:
            got = [features(t.as_py()) for t in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([x[0].astype(np.int32).tobytes() for x in got], pa.binary()), pa.array([x[1].astype(np.float32).tobytes() for x in got], pa.binary())], names=["doc_id", "quality", "at", "value"])

    rows = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(known), "doc_id").select("doc_id", "quality", "text")
    rows = sorted(rows.mapInArrow(run, "doc_id long, quality int, at binary, value binary").collect(), key=lambda r: (r["doc_id"], r["quality"], r["at"]))
    model = Ftrl()
    order = np.random.Generator(np.random.PCG64(7))
    for _ in range(epochs):
        for i in order.permutation(len(rows)):
            r = rows[i]
            model.update(np.frombuffer(r["at"], dtype=np.int32), np.frombuffer(r["value"], dtype=np.float32).astype(float), int(r["quality"] > 0))
    return model.weights(slice(None)).astype(np.float32)


def score(docs: DataFrame, weights: np.ndarray, keep: list[str] | None = None) -> DataFrame:
    """``keep`` columns and ``score``, the probability that the whole text is of quality."""
    spark = docs.sparkSession
    base.ship(spark)
    sent = spark.sparkContext.broadcast(weights)
    names = keep or ["doc_id"]
    schema = docs.select(*names).schema.add("score", "double")

    sent_text = [] if "text" in names else [F.col("text")]
    place = names.index("text") if "text" in names else len(names)

    def run(batches):
        base.release()
        w = sent.value
        for b in batches:
            out = []
            for t in b.column(place):
                at, value = features(t.as_py())
                out.append(float(w[at] @ value))
            p = 1 / (1 + np.exp(-np.clip(np.array(out, dtype=float), -30, 30)))
            yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(p, pa.float64())], names=[*names, "score"])

    return docs.select(*names, *sent_text).mapInArrow(run, schema)


def accepted(docs: DataFrame, weights: np.ndarray, least: float) -> DataFrame:
    """The rows of ``docs`` whose text's score is ``least`` or more, with all their columns and no others."""
    spark = docs.sparkSession
    base.ship(spark)
    sent = spark.sparkContext.broadcast(weights)
    place, level = docs.columns.index("text"), np.log(least / (1 - least))

    def run(batches):
        base.release()
        w = sent.value
        for b in batches:
            out = []
            for t in b.column(place):
                at, value = features(t.as_py())
                out.append(float(w[at] @ value))
            yield b.filter(pa.array(np.array(out, dtype=float) >= level))

    return docs.mapInArrow(run, docs.schema)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The quality of every document."""
    docs = base.table(spark, sf_dir, "documents")
    out = score(docs, train(docs, base.table(spark, sf_dir, "labels")))
    held = F.coalesce(~base.is_train("doc_id", 4, 2), F.lit(False))
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
