"""Linkage: deterministic, probabilistic (broadcast, shuffled, salted), several passes, sources and years; assignment.

Probabilistic linkage joins filters under a cut that stands in the join condition, so that pairs that fail never leave
the join.  The broadcast way is taken only if the smaller side's row count is below a bound; beyond it both sides are
shuffled by block, and blocks whose product of sizes is large are salted.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from reclink.functions import decision, similarity
from reclink.functions.bloom import BloomSpec
from reclink.sources import shared

from . import graph, kernel

#: Rows of filters that may be broadcast: about 40 bytes each.
BROADCAST_ROWS = 2_000_000
#: Comparisons of one block that one task may do before the block is salted.
SALT_PRODUCT = 50_000_000
#: Pairs that one task writes where a whole block is the result.
BLOCK_PAIRS = 5_000_000
#: Comparisons of all with all beyond which the array kernel is used instead of a broadcast join.
KERNEL_PRODUCT = 1_000_000_000


# ---------------------------------------------------------------------------------------------- deterministic


def keep_latest(df: DataFrame, key: str, order: Sequence[Column]) -> DataFrame:
    """One row per non-null, non-blank key."""
    known = df.where(F.coalesce(F.trim(F.col(key)), F.lit("")) != "")
    ranked = known.withColumn("_r", F.row_number().over(W.partitionBy(key).orderBy(*order)))
    return ranked.where("_r = 1").drop("_r")


def deterministic(left: DataFrame, right: DataFrame, on: str) -> dict[str, DataFrame]:
    """matched, left_only and right_only by equality of a shared number; null and blank numbers match nothing."""
    known = lambda d: d.where(F.coalesce(F.trim(F.col(on)), F.lit("")) != "")
    return {"matched": known(left).join(known(right), on), "left_only": left.join(known(right).select(on), on, "left_anti"), "right_only": right.join(known(left).select(on), on, "left_anti")}


# ---------------------------------------------------------------------------------------------- probabilistic


def _sides(spec: BloomSpec):
    return [F.col(f"l.{w}") for w in spec.words], [F.col(f"r.{w}") for w in spec.words]


def _counts(spec: BloomSpec, policy: str, drop_block_field: str | None):
    left, right = _sides(spec)
    if drop_block_field is not None:
        keep = [i for i, (f, _) in enumerate(spec.fields) if f != drop_block_field]
        left, right = [left[i] for i in keep], [right[i] for i in keep]
        return similarity.common(left, right), similarity.ones(left), similarity.ones(right)
    if policy == "pairwise_drop":
        return similarity.pairwise_counts(left, right, F.col("l.has"), F.col("r.has"))
    if policy == "empty":
        held = lambda words, side: [F.when(F.col(f"{side}.has").bitwiseAND(F.lit(1 << i)) != 0, w).otherwise(F.lit(0).cast("long")) for i, w in enumerate(words)]
        left, right = held(left, "l"), held(right, "r")
        return similarity.common(left, right), similarity.ones(left), similarity.ones(right)
    if policy != "default":
        raise ValueError(f"unknown policy {policy}")
    return similarity.common(left, right), F.col("l.ones"), F.col("r.ones")


def small(side: DataFrame, rows: int | None = None) -> DataFrame:
    """The side marked for broadcast if its counted rows are within ``BROADCAST_ROWS``, else as it is."""
    n = side.limit(BROADCAST_ROWS + 1).count() if rows is None else rows
    return F.broadcast(side) if n <= BROADCAST_ROWS else side


def salts(left: DataFrame, right: DataFrame, most: int | None = None) -> DataFrame:
    """block, parts: into how many parts a block's left side is dealt so that no task compares more than ``most``."""
    m = left.groupBy("block").agg(F.count("*").alias("m"))
    n = right.groupBy("block").agg(F.count("*").alias("n"))
    # no more parts than left rows: one row against a right side of any size is the least a task can do
    parts = F.least(F.col("m"), F.ceil(F.col("m") * F.col("n") / (most or SALT_PRODUCT)))
    return m.join(n, "block").select("block", parts.cast("int").alias("parts")).where("parts > 1")


def salted(left: DataFrame, right: DataFrame, cond: Column) -> DataFrame:
    """Join of equal ``block`` under ``cond``, where blocks that cost more than a task may are dealt into parts."""
    deal = small(salts(left, right))
    l = left.join(deal, "block", "left").withColumn("salt", F.pmod(F.xxhash64("id"), F.coalesce("parts", F.lit(1)))).drop("parts")
    r = right.join(deal, "block", "left").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("parts", F.lit(1)).cast("long") - 1))).drop("parts")
    return l.alias("l").join(r.alias("r"), (F.col("l.block") == F.col("r.block")) & (F.col("l.salt") == F.col("r.salt")) & cond)


def block_by_block(left: DataFrame, right: DataFrame) -> DataFrame:
    """All pairs of equal ``block`` without a cut, as many as the blocks' products: nothing but writing them should cost.

    A task takes a range of left rows in the order of their blocks, as many as make about ``BLOCK_PAIRS`` pairs with the
    largest right block.  So ``l.id`` comes in runs and ``r.id`` from a block or two, which files of columns hold in
    fewer bytes than rows of all blocks mixed.  A right side beyond ``BROADCAST_ROWS`` is salted.
    """
    left, right = left.where("block is not null"), right.where("block is not null")
    sizes = right.groupBy("block").agg(F.count("*").alias("n")).agg(F.sum("n").alias("n"), F.max("n").alias("most")).first()
    if (sizes.n or 0) > BROADCAST_ROWS:
        return salted(left, right, F.lit(True))
    parts = max(1, -(-left.count() * (sizes.most or 0) // BLOCK_PAIRS))
    l = left.repartitionByRange(parts, "block", "id")
    return l.alias("l").join(F.broadcast(right.alias("r")), F.col("l.block") == F.col("r.block"))


def grid(left: DataFrame, right: DataFrame, cond: Column, rows: int | None = None) -> DataFrame:
    """All pairs under ``cond`` of two sides of any size: each side is dealt into cells of about ``rows`` rows by hash, and
    every cell of the one meets every cell of the other in a join on the two cells' numbers."""
    rows = rows or int(SALT_PRODUCT**0.5)
    p, q = (max(1, -(-side.count() // rows)) for side in (left, right))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    dealt = lambda n: F.pmod(F.xxhash64("id"), F.lit(n))
    l = left.withColumn("cell_l", dealt(p)).withColumn("cell_r", every(q)).alias("l")
    r = right.withColumn("cell_r", dealt(q)).withColumn("cell_l", every(p)).alias("r")
    return l.join(r, (F.col("l.cell_l") == F.col("r.cell_l")) & (F.col("l.cell_r") == F.col("r.cell_r")) & cond)


def probabilistic(
    left: DataFrame,
    right: DataFrame,
    spec: BloomSpec = BloomSpec(),
    blocking: str = "block",
    lo: int = decision.LOW,
    hi: int | None = decision.HIGH,
    strategy: str = "auto",
    missing: str = "own_block",
    policy: str = "default",
    drop_block_field: str | None = None,
    small_rows: int | None = None,
    prune: bool = True,
    extra: Column | None = None,
) -> DataFrame:
    """id_l, id_r, h, a, b, score, class of the pairs that reach ``lo``.

    ``left`` and ``right`` have id, block, words, ones and has.  ``blocking``: 'block' (equal blocks) or 'exhaustive'.
    ``missing``: 'own_block' (a missing block is a block), 'wildcard' (a missing block meets all), 'fallback_key' (where
    either block is missing, equal ``fallback`` columns meet) or 'none' (a missing block meets none).
    ``policy``: 'default' (a missing field has the bits of its default value), 'empty' (it has none) or 'pairwise_drop'
    (a field missing on one side leaves the comparison).  ``strategy``: 'broadcast', 'shuffle', or 'auto', which counts
    the right side unless ``small_rows`` says its size.  Shuffled, or if 'auto' finds it large, an exhaustive or wildcard
    comparison goes by cells of an array kernel; by a grid of joins, where ``extra`` or ids that are no longs need one.
    """
    h, a, b = _counts(spec, policy, drop_block_field)
    cond = decision.reaches(h, a, b, lo)
    if prune and policy == "default" and drop_block_field is None:
        # no partner with too few or too many bits can reach the cut
        cond = (F.col("l.ones") * lo <= F.col("r.ones") * (20000 - lo)) & (F.col("r.ones") * lo <= F.col("l.ones") * (20000 - lo)) & cond
    if extra is not None:
        cond = cond & extra
    n = None
    if strategy == "auto":
        n = right.limit(BROADCAST_ROWS + 1).count() if small_rows is None else small_rows
        strategy = "broadcast" if n <= BROADCAST_ROWS else "shuffle"
    everyone = grid if strategy == "shuffle" else lambda l, r, c: l.alias("l").join(F.broadcast(r.alias("r")), c)
    by_kernel = extra is None and drop_block_field is None and all(dict(d.dtypes)["id"] == "bigint" for d in (left, right))

    def meet_all(l: DataFrame, r: DataFrame) -> DataFrame:
        if by_kernel and (strategy == "shuffle" or (n is not None and l.count() * n > KERNEL_PRODUCT)):
            found = kernel.by_cells(l, r, spec.words, [w for _, w in spec.fields], lo, False, policy=policy)
            return classed(found.select("id_l", "id_r", *(F.col(c).cast("int").alias(c) for c in "hab")), lo, hi)
        return _told(everyone(l, r, cond), h, a, b, lo, hi)

    if blocking == "exhaustive":
        return meet_all(left, right)

    def equal(l: DataFrame, r: DataFrame) -> DataFrame:
        if strategy == "shuffle":
            return salted(l, r, cond)
        return l.alias("l").join(F.broadcast(r.alias("r")), (F.col("l.block") == F.col("r.block")) & cond)

    told = lambda joined: _told(joined, h, a, b, lo, hi)
    if missing == "own_block":
        fill = F.coalesce("block", F.lit(""))
        return told(equal(left.withColumn("block", fill), right.withColumn("block", fill)))
    if missing == "none":
        return told(equal(left, right))
    if missing not in ("wildcard", "fallback_key"):
        raise ValueError(f"unknown way with missing blocks: {missing}")
    other = meet_all if missing == "wildcard" else lambda l, r: told(equal(l.withColumn("block", F.col("fallback")), r.withColumn("block", F.col("fallback"))))
    some = other(left.where("block is null"), right).unionByName(other(left.where("block is not null"), right.where("block is null")))
    return told(equal(left, right)).unionByName(some)


def _told(joined: DataFrame, h: Column, a: Column, b: Column, lo: int, hi: int | None) -> DataFrame:
    wide = joined.select(F.col("l.id").alias("id_l"), F.col("r.id").alias("id_r"), h.alias("h"), a.alias("a"), b.alias("b"))
    return classed(wide, lo, hi)


def classed(wide: DataFrame, lo: int, hi: int | None) -> DataFrame:
    """Pairs with their score and class."""
    return wide.select("*", similarity.dice10k(F.col("h"), F.col("a"), F.col("b")).alias("score"), decision.classify(F.col("h"), F.col("a"), F.col("b"), lo, hi).alias("class"))


def unmatched(side: DataFrame, pairs: DataFrame, side_id: str, pair_id: str) -> DataFrame:
    """Rows of a side that no pair holds."""
    return side.join(pairs.select(F.col(pair_id).alias(side_id)).distinct(), side_id, "left_anti")


def passes(left: DataFrame, right: DataFrame, configs: Sequence[Callable[[DataFrame, DataFrame], DataFrame]]) -> DataFrame:
    """Pass after pass, each on the right rows that the ones before left unlinked: pairs with the pass's number."""
    out = None
    for i, run in enumerate(configs):
        found = run(left, right).withColumn("pass", F.lit(i))
        out = found if out is None else out.unionByName(found)
        if i + 1 < len(configs):
            right = unmatched(right, found, "id", "id_r")
    return out


def star(registry: DataFrame, sources: Mapping[str, DataFrame], run: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """One registry against each of several sources: pairs with the source's name."""
    out = None
    for name, source in sources.items():
        found = run(registry, source).withColumn("source", F.lit(name))
        out = found if out is None else out.unionByName(found)
    return out


def longitudinal(registry: DataFrame, others: DataFrame, spec: BloomSpec = BloomSpec(), lo: int = decision.LOW, hi: int | None = decision.HIGH) -> DataFrame:
    """Version by version in one job: year and block are one key.  Both sides have a ``year``; so do the pairs."""
    block = lambda d: d.where("block is not null").withColumn("block", F.concat_ws("|", "year", "block")).withColumn("id", F.struct("year", "id"))
    found = probabilistic(block(registry), block(others), spec, lo=lo, hi=hi, missing="none")
    return found.select(F.col("id_r.year").alias("year"), F.col("id_l.id").alias("id_l"), F.col("id_r.id").alias("id_r"), "h", "a", "b", "score", "class")


def household_pass(unlinked: DataFrame, registry: DataFrame, households: DataFrame, spec: BloomSpec, lo: int = decision.LOW) -> DataFrame:
    """Family fallback for rows without identity of their own: id_r, household_id, guardian (the registry's id), score,
    members (of the household).

    ``unlinked`` holds the filters of the guardian's name and the city, ``registry`` those of its persons, ``households``
    (id, household_id).  Each unlinked row takes its best guardian, the smallest id of equals.
    """
    best = assign(probabilistic(registry, unlinked, spec, lo=lo, missing="none"), "best")
    size = households.groupBy("household_id").agg(F.count("*").alias("members"))
    found = best.select("id_r", F.col("id_l").alias("guardian"), "score").join(households.withColumnRenamed("id", "guardian"), "guardian")
    return found.join(size, "household_id").select("id_r", "household_id", "guardian", "score", "members")


# ---------------------------------------------------------------------------------------------- assignment


def assign(pairs: DataFrame, mode: str = "best", materialize: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """One partner each: 'best' (per right row), 'mutual' (best of both sides), 'greedy' (mutual bests, round by round).

    Ties go to the smaller ids.  ``greedy`` cuts its lineage with ``materialize`` (a table in the shared folder) each round and
    stops only when nothing is left.  A group of equal scores in which each left row meets each right row, and none has a
    better or equal pair elsewhere, is settled at once: its n-th smallest ids go together, as round by round.
    """
    by_r = W.partitionBy("id_r").orderBy(F.desc("score"), "id_l")
    by_l = W.partitionBy("id_l").orderBy(F.desc("score"), "id_r")
    if mode == "best":
        return pairs.withColumn("_r", F.row_number().over(by_r)).where("_r = 1").drop("_r")

    def mutual(p):
        return p.withColumn("_r", F.row_number().over(by_r)).withColumn("_l", F.row_number().over(by_l)).where("_r = 1 and _l = 1").drop("_r", "_l")

    if mode == "mutual":
        return mutual(pairs)
    keep = materialize or shared.materialize
    names, left, out, n = pairs.columns, keep(pairs), None, 0

    def settled(p):
        best = lambda x: F.rank().over(W.partitionBy(x).orderBy(F.desc("score")))
        p = p.withColumn("_r", F.row_number().over(by_r)).withColumn("_l", F.row_number().over(by_l)).withColumn("_tr", best("id_r") == 1).withColumn("_tl", best("id_l") == 1)
        for x, y in ("lr", "rl"):  # how many best partners a row has, and the least of them
            over, own = W.partitionBy(f"id_{x}"), F.when(F.col(f"_t{x}"), F.col(f"id_{y}"))
            p = p.withColumn(f"_n{x}", F.count(own).over(over)).withColumn(f"_a{x}", F.min(own).over(over))
        group = W.partitionBy("score", "_al", "_ar")
        p = p.where("_tl and _tr")
        p = p.withColumn("_il", F.dense_rank().over(group.orderBy("id_l"))).withColumn("_ir", F.dense_rank().over(group.orderBy("id_r")))
        width = {x: F.max(f"_i{x}").over(group) for x in "lr"}
        whole = (F.count("*").over(group) == width["l"] * width["r"]) & (F.max("_nl").over(group) == width["r"]) & (F.max("_nr").over(group) == width["l"])
        return p.withColumn("_whole", whole).where("(_r = 1 and _l = 1) or (_whole and _il = _ir)").select(*names)

    while out is None or left.limit(1).count():
        rest, got, n = left, keep(settled(left)), n + 1
        out = got if out is None else out.unionByName(got)
        out = keep(out) if n % 20 == 0 else out
        for x in ("id_l", "id_r"):
            gone = got.select(F.col(x).alias("_gone"))
            left = left.join(gone, F.col(x).eqNullSafe(F.col("_gone")), "left_anti")
        before, left = rest, keep(left)
        shared.discard(before)  # what is left stands in the table just written
    return out


def components(pairs: DataFrame, max_iter: int | None = None) -> DataFrame:
    """(node, root) over pairs (u, v) of any one id type: persons linked across sources and years.  Whole in any case; with
    ``max_iter`` it is an error to need more rounds."""
    return graph.components(pairs.select("u", "v"), max_iter)
