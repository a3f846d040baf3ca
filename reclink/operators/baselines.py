"""What the engine is compared with."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from reclink.functions import decision, similarity
from reclink.functions.bloom import ALPHABET, BloomSpec, masks, ngrams
from reclink.sources import flat

from . import kernel, linkage

#: Right rows that ``row_map`` sends out at once.
BLOCK_ROWS = 100_000


def exhaustive(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW, hi: int | None = decision.HIGH) -> DataFrame:
    """Every pair compared, nothing pruned."""
    return linkage.probabilistic(left, right, spec, blocking="exhaustive", lo=lo, hi=hi, strategy="broadcast", prune=False)


def dense_kernel(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW) -> DataFrame:
    """Every pair, by tiles of packed words in an array kernel; one task per row range, as threads have lines of a file.

    The right side goes to every task, so it must be small: ``linkage.BROADCAST_ROWS`` rows at most.  A task
    holds ``kernel.HELD_ROWS`` left rows and tiles of pairs, so that what it holds does not grow with the left side.
    """
    spark, widths = left.sparkSession, [w for _, w in spec.fields]
    rows = right.select("id", *spec.words).limit(linkage.BROADCAST_ROWS + 1).toArrow()
    if rows.num_rows > linkage.BROADCAST_ROWS:
        raise ValueError("the right side is too large for this baseline")
    small = spark.sparkContext.broadcast((rows.column("id").to_numpy(), kernel.pack(kernel.numpy_words(rows, spec.words), widths)))

    def run(batches):
        other, held = kernel.Side(*small.value), []

        def found():
            ids, words = (np.concatenate(x, axis=-1) for x in zip(*held))
            return kernel.batches(kernel.pairs_by_word(kernel.Side(ids, words), other, lo))

        for batch in batches:
            held.append((batch.column("id").to_numpy(), kernel.pack(kernel.numpy_words(batch, spec.words), widths)))
            if sum(len(ids) for ids, _ in held) >= kernel.HELD_ROWS:
                yield from found()
                held.clear()
        if held:
            yield from found()

    return left.select("id", *spec.words).mapInArrow(run, kernel.SCHEMA)


def dense_kernel_files(spark: SparkSession, left_path: str, right_path: str, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW, threads: int = 4) -> DataFrame:
    """The kernel over ready files of bit lines (``flat.write_bits``), the left one's lines dealt to ``threads`` tasks."""
    left = flat.read_bits(spark, left_path, spec)
    return dense_kernel(left.repartition(threads), flat.read_bits(spark, right_path, spec), spec, lo)


def encode_kernel(rows: DataFrame, spec: BloomSpec = BloomSpec()) -> DataFrame:
    """Filter building as an array kernel: id and words of standardised fields, a mask looked up per pair of characters."""
    n = len(ALPHABET)
    fields = [f for f, _ in spec.fields]
    tables = [np.array([*masks(w, spec.k, spec.key, spec.scheme), 0], dtype=np.uint64) for _, w in spec.fields]
    code = np.full(256, n, dtype=np.int64)
    code[[ord(c) for c in ALPHABET]] = np.arange(n)

    def run(batches):
        for b in batches:
            words = []
            for k, table in enumerate(tables, 1):
                texts = [(t or "").encode("latin-1", "replace") for t in b.column(k).to_pylist()]
                ends = np.cumsum([len(t) for t in texts])
                flat_codes = code[np.frombuffer(b"".join(texts), dtype=np.uint8)]
                a, z = flat_codes[:-1], flat_codes[1:]
                pair = np.where((a < n) & (z < n), a * n + z, n * n)
                pair[ends[(ends > 0) & (ends < len(flat_codes))] - 1] = n * n  # across two texts
                word = np.zeros(len(texts) + 1, dtype=np.uint64)
                np.bitwise_or.at(word, np.searchsorted(ends, np.arange(len(pair)), side="right"), table[pair])
                words.append(pa.array(word[:-1].astype(np.int64)))
            yield pa.RecordBatch.from_arrays([b.column(0), *words], names=["id", *spec.words])

    return rows.select(F.col("id").cast("long"), *fields).mapInArrow(run, "id long, " + ", ".join(f"{w} long" for w in spec.words))


def group_kernel(rows: DataFrame, key: str) -> DataFrame:
    """Counts per value, per batch in an array kernel; a task sends on as many rows as its batches have values."""

    def run(batches):
        for b in batches:
            got = pa.compute.value_counts(b.column(0))
            yield pa.RecordBatch.from_arrays([got.field("values").cast(pa.string()), got.field("counts").cast(pa.int64())], names=[key, "n"])

    return rows.select(F.col(key).cast("string")).mapInArrow(run, f"{key} string, n long").groupBy(key).agg(F.sum("n").alias("n"))


def row_map(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW) -> DataFrame:
    """A Python function per row that loops over a broadcast list: only to measure what expressions save.

    The right side goes out in blocks of about ``BLOCK_ROWS`` rows by hash of the row, so that all of it is compared.
    """
    right = right.select("id", *spec.words)
    blocks = max(1, -(-right.count() // BLOCK_ROWS))

    def against(block: int) -> DataFrame:
        rows = right.where(F.pmod(F.xxhash64(*right.columns), F.lit(blocks)) == block)
        listed = left.sparkSession.sparkContext.broadcast([tuple(r) for r in rows.collect()])

        @F.udf("array<bigint>")
        def partners(*words):
            out = []
            for other in listed.value:
                h = sum(bin(x & y).count("1") for x, y in zip(words, other[1:]))
                total = sum(bin(x).count("1") for x in words) + sum(bin(y).count("1") for y in other[1:])
                if total and 20000 * h >= lo * total:
                    out.append(other[0])
            return out

        return left.select(F.col("id").alias("id_l"), F.explode(partners(*spec.words)).alias("id_r"))

    return reduce(DataFrame.unionAll, map(against, range(blocks)))


def exact_match(left: DataFrame, right: DataFrame, fields: list[str]) -> DataFrame:
    """Equality of standardised fields."""
    cond = [F.col(f"l.{f}") == F.col(f"r.{f}") for f in fields]
    return left.alias("l").join(right.alias("r"), cond).select(F.col("l.id").alias("id_l"), F.col("r.id").alias("id_r"))


#: Words of a signature of grams, and the bits of each.
SIGN_WORDS, SIGN_WIDTH = 2, 62


def signature(grams: str) -> list[Column]:
    """Words in which each gram sets one bit.  A bit that only one of two sets has is a gram that only it has, so that
    bits which differ are at most as many as grams that do."""
    places = F.transform(grams, lambda g: F.pmod(F.xxhash64(g), F.lit(SIGN_WORDS * SIGN_WIDTH)))
    bit = lambda p: F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(p, F.lit(SIGN_WIDTH)).cast("int"))
    word = lambda k: F.aggregate(places, F.lit(0).cast("long"), lambda acc, p: F.when(F.floor(p / SIGN_WIDTH) == k, acc.bitwiseOR(bit(p))).otherwise(acc))
    return [word(k).alias(f"s{k}") for k in range(SIGN_WORDS)]


def plaintext(left: DataFrame, right: DataFrame, fields: list[str], lo: int = decision.LOW, block: str | None = "city") -> DataFrame:
    """Dice over the fields' raw bigrams, without filters, on pairs of one block.

    The array kernel leaves out pairs whose signatures differ in more bits than the cut allows grams to; the others are
    compared gram by gram.
    """

    def named(f: str):
        return F.transform(ngrams(F.coalesce(F.col(f), F.lit(""))), lambda g: F.concat(F.lit(f"{f}:"), g))

    def tag(d: DataFrame) -> DataFrame:
        held = d.select("id", F.col(block).alias("block") if block else F.lit("").alias("block"), F.concat(*map(named, fields)).alias("grams"))
        return held.select("id", "block", "grams", F.size("grams").alias("n"), *signature("grams"))

    l, r = tag(left), tag(right)
    near = kernel.by_cells(l, r, [f"s{k}" for k in range(SIGN_WORDS)], [SIGN_WIDTH] * SIGN_WORDS, lo, True, size="n").select("id_l", "id_r").distinct()
    side = lambda d, x: d.select(F.col("id").alias(f"id_{x}"), F.col("block").alias(f"block_{x}"), F.col("grams").alias(f"grams_{x}"))
    pairs = near.join(side(l, "l"), "id_l").join(side(r, "r"), "id_r").where("block_l = block_r")
    h, a, b = F.size(F.array_intersect("grams_l", "grams_r")), F.size("grams_l"), F.size("grams_r")
    return pairs.where(decision.reaches(h, a, b, lo)).select("id_l", "id_r", similarity.dice10k(h, a, b).alias("score"))


def rdd_equivalents(df: DataFrame, column: str) -> DataFrame:
    """What the four building blocks of a record-at-a-time design are here: a projection (map), an Arrow batch function
    (map by partition), a bounded take (collect) and an aggregate (count), as one summary row."""

    def lengths(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([len(x.as_py() or "") for x in b.column(0)], pa.int64())], names=["n"])

    mapped = df.select(F.length(F.coalesce(F.col(column), F.lit(""))).cast("long").alias("n")).agg(F.sum("n").alias("mapped_sum"))
    by_part = df.select(column).mapInArrow(lengths, "n long").agg(F.sum("n").alias("partition_sum"))
    return mapped.crossJoin(by_part).crossJoin(df.agg(F.count("*").alias("rows")))
