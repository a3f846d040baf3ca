"""Pruning candidate pairs before their bits are compared.  All but ``lsh`` keep every pair that reaches the cut."""

from __future__ import annotations

import random
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reclink.functions import decision, similarity
from reclink.functions.bloom import BloomSpec

from . import kernel, linkage

MAX_DEPTH = 12
#: Rows that frequencies of bits are taken from.  They decide what is fast, never what is found.
SPLIT_ROWS = 20_000


def length_band(left: DataFrame, right: DataFrame, lo: int, cond: Column) -> DataFrame:
    """Join of rows (id, ones, ...) whose bit counts allow a score of ``lo``, under ``cond``: each right row stands once
    for every count that a partner may have, so the band is an equality.  Counts are few, so they are dealt into parts."""
    return linkage.salted(left.withColumn("block", F.col("ones")), right.withColumn("block", _partners(lo)), cond)


def _partners(lo: int) -> Column:
    """The counts of bits that a partner may have, one row each."""
    return F.explode(F.sequence(F.ceil(F.col("ones") * lo / (20000 - lo)).cast("int"), F.floor(F.col("ones") * (20000 - lo) / lo).cast("int")))


def fields_bound(spec: BloomSpec, lo: int) -> Column:
    """True if the fields' bit counts allow the cut: common bits are at most the sum of the smaller counts."""
    most = sum((F.least(F.bit_count(f"l.{w}"), F.bit_count(f"r.{w}")) for w in spec.words), F.lit(0))
    return 20000 * most >= lo * (F.col("l.ones") + F.col("r.ones"))


def bit_shares(side: DataFrame, spec: BloomSpec) -> dict[tuple[str, int], float]:
    """The share of ``SPLIT_ROWS`` rows in which each position is set; so many rows of a few words reach the driver."""
    rows = side.select(*spec.words).limit(SPLIT_ROWS).toArrow()
    words = {w: rows.column(w).to_numpy() for w in spec.words}
    return {(f"w_{f}", p): float(((words[f"w_{f}"] >> p) & 1).mean()) if rows.num_rows else 0.0 for f, w in spec.fields for p in range(w)}


def choose_bits(side: DataFrame, spec: BloomSpec, depth: int) -> list[tuple[str, int]]:
    """The ``depth`` positions whose share is nearest one half: the tree's split bits."""
    shares = bit_shares(side, spec)
    return sorted(shares, key=lambda s: (abs(shares[s] - 0.5), s))[:depth]


def leaf(bits: Sequence[tuple[str, int]]) -> Column:
    """Leaf number of a record: its chosen bits."""
    return sum((F.col(w).bitwiseAND(F.lit(1 << p)).cast("boolean").cast("int") * (1 << i) for i, (w, p) in enumerate(bits)), F.lit(0))


def multibit(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW, hi: int | None = decision.HIGH, depth: int = 8, bits: Sequence[tuple[str, int]] | None = None, extra: Column | None = None) -> DataFrame:
    """The pairs of an exhaustive comparison, by a multi-bit tree: id_l, id_r, h, a, b, score, class.

    Left rows lie in the leaf that their chosen bits name.  A right row with ``b`` bits meets a leaf that differs from
    its own in ``x`` bits set on the left only and ``y`` set on the right only; then h <= b - y and a >= h + x, so that
    no score in the leaf is above 2(b - y) / (2b - y + x): the leaf is listed only if that reaches the cut.
    """
    depth = min(depth, MAX_DEPTH)
    bits = list(bits or choose_bits(left, spec, depth))
    leaves = left.sparkSession.range(1 << len(bits)).select(F.col("id").cast("int").alias("leaf"))
    own = right.withColumn("own", leaf(bits).cast("int"))
    x = F.bit_count(F.col("leaf").bitwiseAND(F.bitwise_not(F.col("own"))))
    y = F.bit_count(F.col("own").bitwiseAND(F.bitwise_not(F.col("leaf"))))
    h = F.col("ones") - y
    # with h = b - y common bits the left side has at least h + x bits: the best score of the leaf
    listed = own.join(F.broadcast(leaves), (20000 * h >= lo * (F.col("ones") + h + x)) & (h > 0))
    joined = left.withColumn("leaf", leaf(bits).cast("int")).alias("l").join(linkage.small(listed).alias("r"), (F.col("l.leaf") == F.col("r.leaf")) & _cut(spec, lo) & (F.lit(True) if extra is None else extra))
    return _pairs(joined, spec, lo, hi)


def _cut(spec: BloomSpec, lo: int) -> Column:
    hh = similarity.common([F.col(f"l.{w}") for w in spec.words], [F.col(f"r.{w}") for w in spec.words])
    return decision.reaches(hh, F.col("l.ones"), F.col("r.ones"), lo)


def _pairs(joined: DataFrame, spec: BloomSpec, lo: int, hi: int | None) -> DataFrame:
    h = similarity.common([F.col(f"l.{w}") for w in spec.words], [F.col(f"r.{w}") for w in spec.words])
    wide = joined.select(F.col("l.id").alias("id_l"), F.col("r.id").alias("id_r"), h.alias("h"), F.col("l.ones").alias("a"), F.col("r.ones").alias("b"))
    return wide.select("*", similarity.dice10k(F.col("h"), F.col("a"), F.col("b")).alias("score"), decision.classify(F.col("h"), F.col("a"), F.col("b"), lo, hi).alias("class"))


def by_length(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW, hi: int | None = decision.HIGH) -> DataFrame:
    """The pairs of an exhaustive comparison, through the band of bit counts and the fields' bound."""
    return _pairs(length_band(left, right, lo, fields_bound(spec, lo) & _cut(spec, lo)), spec, lo, hi)


def candidates(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW) -> DataFrame:
    """way, candidates: pairs left to compare without bounds, by bit counts, and by bit counts and fields.

    The bounds see counts of bits only, so rows of equal counts are one row with their number, and no pair of rows is made.
    """
    counts = [f"c_{f}" for f, _ in spec.fields]
    number = lambda d, n: d.groupBy("ones", *(F.bit_count(w).alias(c) for c, w in zip(counts, spec.words))).agg(F.count("*").alias(n))
    every = left.agg(F.count("*").alias("m")).crossJoin(right.agg(F.count("*").alias("n"))).select(F.lit("exhaustive").alias("way"), (F.col("m") * F.col("n")).alias("candidates"))
    l, r = number(left, "m").withColumn("band", F.col("ones")).alias("l"), number(right, "n").withColumn("band", _partners(lo)).alias("r")
    most = sum((F.least(f"l.{c}", f"r.{c}") for c in counts), F.lit(0))
    ways = F.array(F.struct(F.lit("length").alias("way"), F.lit(True).alias("ok")), F.struct(F.lit("fields").alias("way"), (20000 * most >= lo * (F.col("l.ones") + F.col("r.ones"))).alias("ok")))
    met = l.join(r, F.col("l.band") == F.col("r.band")).select((F.col("m") * F.col("n")).alias("pairs"), F.explode(ways).alias("x"))
    told = met.groupBy("x.way").agg(F.coalesce(F.sum(F.when(F.col("x.ok"), F.col("pairs"))), F.lit(0)).alias("candidates"))
    named = left.sparkSession.range(2).select(F.when(F.col("id") == 0, "length").otherwise("fields").alias("way"))
    return every.unionByName(named.join(told, "way", "left").select("way", F.coalesce("candidates", F.lit(0)).alias("candidates")))


def set_positions(spec: BloomSpec) -> Column:
    """Global positions set in a record."""
    at, lists = 0, []
    for f, w in spec.fields:
        lists.append(F.filter(F.array(*(F.when(F.col(f"w_{f}").bitwiseAND(F.lit(1 << p)) != 0, F.lit(at + p)) for p in range(w))), lambda x: x.isNotNull()))
        at += w
    return F.concat(*lists)


def by_prefix(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW, hi: int | None = decision.HIGH) -> DataFrame:
    """The pairs of an exhaustive comparison, through shared positions in the prefixes of both sides' position lists.

    A record with a bits needs at least ``a * t / (2 - t)`` of them in common with any partner, so two partners share a
    position among the first ``a - that + 1`` of one common order: the rarest first.  Ids are longs and each row's own.
    """
    need = F.ceil(F.col("ones") * lo / (20000 - lo))
    rank = _rarity(left, spec)
    head = F.slice(F.array_sort(F.transform(set_positions(spec), lambda p: F.element_at(rank, p + 1))), F.lit(1), F.greatest(F.lit(1), (F.col("ones") - need + 1)).cast("int"))
    spread = lambda d: d.select("id", *spec.words, F.explode(head).alias("block"))
    # rows that share a position meet in the array kernel; a pair that shares several of them counts once
    met = kernel.by_cells(spread(left), spread(right), spec.words, [w for _, w in spec.fields], lo, True).distinct()
    return linkage.classed(met.select("id_l", "id_r", *(F.col(c).cast("int").alias(c) for c in "hab")), lo, hi)


def _rarity(side: DataFrame, spec: BloomSpec) -> Column:
    """The place of each position in the order of how often it is set, the rarest first."""
    shares = list(bit_shares(side, spec).values())
    place = {i: n for n, i in enumerate(sorted(range(len(shares)), key=lambda i: (shares[i], i)))}
    return F.array(*(F.lit(place[i]) for i in range(len(shares))))


def bands(spec: BloomSpec = BloomSpec(), n: int = 16, bits: int = 12, seed: int = 1) -> list[list[tuple[str, int]]]:
    """The bits sampled for each band."""
    rng = random.Random(seed)
    spots = [(f"w_{f}", p) for f, w in spec.fields for p in range(w)]
    return [rng.sample(spots, bits) for _ in range(n)]


def lsh(left: DataFrame, right: DataFrame, spec: BloomSpec = BloomSpec(), n: int = 16, bits: int = 12, seed: int = 1, lo: int = decision.LOW, hi: int | None = decision.HIGH) -> DataFrame:
    """Approximate: pairs that agree on all sampled bits of some band.  Recall is to be measured."""
    bands_of = bands(spec, n, bits, seed)
    keys = []
    for b, chosen in enumerate(bands_of):
        keys.append(F.struct(F.lit(b).alias("band"), sum((F.col(w).bitwiseAND(F.lit(1 << p)).cast("boolean").cast("int") * (1 << i) for i, (w, p) in enumerate(chosen)), F.lit(0)).alias("key")))
    spread = lambda d, n: d.select("*", F.explode(F.array(*keys)).alias("x")).select("*", "x.band", "x.key").drop("x").alias(n)
    joined = spread(left, "l").join(spread(right, "r"), (F.col("l.band") == F.col("r.band")) & (F.col("l.key") == F.col("r.key")) & _cut(spec, lo))
    return _pairs(joined, spec, lo, hi).distinct()
