"""Embedding near-duplicates by an epsilon grid order join.

Method: equal vectors collapse into classes.  Unit vectors are turned to their principal axes; cells of half epsilon on
the leading ones order them lexicographically.  The ordered sequence is cut into blocks; blocks whose boxes (on all
axes) are further apart than epsilon are never joined.  Two blocks are joined by halving the longer sequence interval
again and again, skipping pairs of intervals whose boxes are provably distant.  In short intervals, the leading
components and the length of the rest bound each product from above, which skips nearly all rows; only those left are
compared by whole products, and where rounding could decide, on the original vectors.  A block's rows travel as one packed row, so the work is a join of block numbers, split by blocks and not by values: one
crowded cell is many blocks.  What a join of blocks sends on is sums per vector and a spanning forest, never all pairs.

How much is skipped depends on the vectors: boxes skip much where vectors lie in clusters and little where they fill
space evenly, as the given ones do; the bound then still spares nearly all whole products, but every pair of blocks meets.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components link with nothing; vectors of
different sizes have no cosine, each size is joined by itself; repeated rows are vectors of their own; a row without an
id counts as a link and is kept unless linked; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import base, graph, vectors

BLOCK, LEAF, GRID_DIMS = 4096, 512, 8
#: Rows of blocks that a task keeps ready between the pairs of blocks it joins.
KEPT_ROWS = 40_000
#: Leading axes on which rows of short intervals are held apart before their whole products are taken.
LEAD = 16
NEAR = 1e-9


def principal_axes(x: np.ndarray, d: int) -> np.ndarray:
    """Orthonormal axes by falling variance of a sample of unit rows."""
    if len(x) < 2:
        return np.eye(d)
    _, axes = np.linalg.eigh(np.cov(x.T).reshape(d, d))
    return np.ascontiguousarray(axes[:, ::-1])


def _apart(a: np.ndarray, b: np.ndarray) -> float:
    """Least squared distance of two boxes, rows (low, high)."""
    gap = np.maximum(0, np.maximum(a[0] - b[1], b[0] - a[1]))
    return float(gap @ gap)


class Side:
    """Unit rows in grid order with what a join asks of them: boxes of intervals, each made once, and bounds."""

    def __init__(self, x: np.ndarray):
        self.x = x
        rest = np.sqrt((x[:, LEAD:] ** 2).sum(axis=1, keepdims=True))
        #: Rows whose dot products are never below those of x: the leading components and the length of the rest.
        self.most = np.ascontiguousarray(np.concatenate([x[:, :LEAD], rest], axis=1), dtype=np.float32)
        self.boxes: dict[tuple[int, int], np.ndarray] = {}

    def box(self, lo: int, hi: int) -> np.ndarray:
        if (lo, hi) not in self.boxes:
            self.boxes[lo, hi] = np.stack([self.x[lo:hi].min(axis=0), self.x[lo:hi].max(axis=0)])
        return self.boxes[lo, hi]


def ego_join(x: np.ndarray | Side, y: np.ndarray | Side | None, cut: float, exact: Callable[[int, int], float] | None = None, seen: list[int] | None = None):
    """Index pairs of unit rows with a dot product of ``cut`` or more, as arrays per leaf; ``y`` None joins x with itself.

    Yields (rows of x, rows of y, matrix of matches).  Rows are in grid order, so halves of an interval are compact.  In
    a leaf, whole products are taken of rows that some partner may reach by its leading components and the length of the
    rest.  ``exact`` gives the product of a row of x and one of y where rounding could decide; ``seen`` counts pairs of
    rows in all and those whose whole product was taken.
    """
    eps2 = (2 - 2 * cut) * (1 + 1e-9) + 1e-12
    own = y is None
    one = x if isinstance(x, Side) else Side(x)
    two = one if own else y if isinstance(y, Side) else Side(y)
    x, y = one.x, two.x
    exact = exact or (lambda i, j: math.fsum(x[i] * y[j]))
    stack = [((0, len(x)), (0, len(y)))] if len(x) and len(y) else []
    while stack:
        (a, b), (c, d) = stack.pop()
        if own and d <= a:
            continue
        if (a, b) != (c, d) and _apart(one.box(a, b), two.box(c, d)) > eps2:
            continue
        if b - a <= LEAF and d - c <= LEAF:
            may = one.most[a:b] @ two.most[c:d].T >= cut - 1e-5
            if own and a == c:
                may = np.triu(may, 1)
            i, j = a + np.flatnonzero(may.any(axis=1)), c + np.flatnonzero(may.any(axis=0))
            if not len(i):
                continue
            got = x[i] @ y[j].T
            match = got >= cut
            for k, m in np.argwhere(np.abs(got - cut) < NEAR):
                match[k, m] = exact(int(i[k]), int(j[m])) >= cut
            if own and a == c:
                match &= i[:, None] < j[None, :]
            if seen is not None:
                seen[1] += match.size
            if match.any():
                yield i, j, match
            continue
        if b - a >= d - c:
            m = (a + b) // 2
            if own and (a, b) == (c, d):
                stack += [((a, m), (a, m)), ((a, m), (m, b)), ((m, b), (m, b))]
            else:
                stack += [((a, m), (c, d)), ((m, b), (c, d))]
        else:
            m = (c + d) // 2
            stack += [((a, b), (c, m)), ((a, b), (m, d))]
    if seen is not None:
        seen[0] += len(x) * len(y)


def _forest(match: np.ndarray, left: np.ndarray, right: np.ndarray) -> list[tuple[int, int]]:
    """Edges that join what a matrix of matches joins, one per row or column at most."""
    rows, cols = np.arange(match.shape[0]), np.arange(match.shape[1]) + match.shape[0]
    big = match.shape[0] + match.shape[1]
    while True:
        r = np.minimum(rows, np.where(match, cols[None, :], big).min(axis=1))
        c = np.minimum(cols, np.where(match, r[:, None], big).min(axis=0))
        if (r == rows).all() and (c == cols).all():
            break
        rows, cols = r, c
    named = np.concatenate([left, right])
    labels = np.concatenate([rows, cols])
    return [(int(named[i]), int(named[k])) for i, k in enumerate(labels) if i != k]


def _meet(blocks: DataFrame, cut: float) -> DataFrame:
    """(a, b): pairs of blocks whose leading cells meet and whose boxes are no further apart than epsilon."""
    eps = math.sqrt(2 - 2 * cut)
    cell = lambda x, by: (F.floor(F.element_at(x, 1) / eps) + by).cast("int")
    one = blocks.select(F.col("block").alias("a"), F.col("lo").alias("lo_a"), F.col("hi").alias("hi_a"), F.explode(F.sequence(cell("lo", -1), cell("hi", 1))).alias("c"))
    two = blocks.select(F.col("block").alias("b"), F.col("lo").alias("lo_b"), F.col("hi").alias("hi_b"), F.explode(F.sequence(cell("lo", 0), cell("hi", 0))).alias("c"))
    gaps = "transform(sequence(0, size(lo_a) - 1), i -> greatest(0D, lo_a[i] - hi_b[i], lo_b[i] - hi_a[i]))"
    far = F.expr(f"aggregate({gaps}, 0D, (s, g) -> s + g * g)")
    return one.join(two, "c").where((F.col("a") <= F.col("b")) & (far <= (2 - 2 * cut) * (1 + 1e-9) + 1e-12)).select("a", "b").distinct()


def _cosine(a: np.ndarray, b: np.ndarray) -> float:
    """Of original vectors, rounded once."""
    a, b = a / np.abs(a).max(), b / np.abs(b).max()
    return math.fsum(a * b) / math.sqrt(math.fsum(a * a) * math.fsum(b * b))


def links(classes: DataFrame, cut: float, d: int, block: int = BLOCK) -> DataFrame:
    """(u, v, w): rows with v are edges of a spanning forest, rows without it are link counts of u to add up."""
    spark = classes.sparkSession
    base.ship(spark)
    axes = spark.sparkContext.broadcast(principal_axes(vectors.sample(classes), d))
    eps = math.sqrt(2 - 2 * cut)
    lead = min(GRID_DIMS, d)

    def place(batches):
        base.release()
        for b in batches:
            if b.num_rows:
                y = vectors.unit(vectors.matrix(b.column(2))) @ axes.value
                cells = np.floor(y[:, :lead] * (2 / eps)).astype(np.int64) + 128  # two cells to epsilon
                key = pa.array([bytes(r) for r in np.clip(cells, 0, 255).astype(np.uint8)], pa.binary())
                yield pa.RecordBatch.from_arrays([*b.columns, key, pa.array(y[:, 0])], names=["class", "n", "embedding", "cell", "y0"])

    placed = classes.select("class", "n", "embedding").mapInArrow(place, "class long, n long, embedding array<double>, cell binary, y0 double")
    n_blocks = max(1, -(-classes.count() // block))
    # as many blocks as the rows need, into however many partitions a session deals ranges
    ordered = placed.repartitionByRange(n_blocks, "cell", "y0", "class").coalesce(n_blocks).sortWithinPartitions("cell", "y0", "class")

    def bundle(batches):
        from pyspark import TaskContext

        held, count, made = [], 0, 0
        part = TaskContext.get().partitionId()

        def out():
            t = pa.Table.from_batches(held)
            x = vectors.matrix(t.column("embedding"))
            y = vectors.unit(x) @ axes.value
            lo, hi = y.min(axis=0), y.max(axis=0)
            row = (part * 100_000 + made, t.column("class").to_numpy().tobytes(), t.column("n").to_numpy().tobytes(), x.astype("<f8").tobytes(), lo.tolist(), hi.tolist())
            kinds = (pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.list_(pa.float64()), pa.list_(pa.float64()))
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds)], names=["block", "names", "sizes", "x", "lo", "hi"])

        for b in batches:
            for at in range(0, b.num_rows, block):
                held.append(b.slice(at, block))
                count += held[-1].num_rows
                if count >= 2 * block:
                    yield out()
                    held, count, made = [], 0, made + 1
        if count:
            yield out()

    blocks = base.materialize(ordered.mapInArrow(bundle, "block long, names binary, sizes binary, x binary, lo array<double>, hi array<double>"), "blocks")
    met = _meet(blocks, cut)
    side = lambda s: blocks.select(F.col("block").alias(s), *(F.col(c).alias(f"{c}_{s}") for c in ("names", "sizes", "x")))
    both = met.join(side("a"), "a").join(side("b"), "b").select("a", "b", *(f"{c}_{s}" for s in "ab" for c in ("names", "sizes", "x")))

    def join(batches):
        kept: dict[int, tuple] = {}  # blocks met last, up to ``KEPT_ROWS`` rows

        def block(number: int, names: bytes, sizes: bytes, x: bytes) -> tuple:
            got = kept.pop(number, None)
            if got is None:
                given = np.frombuffer(x, dtype="<f8").reshape(-1, d)
                got = np.frombuffer(names, dtype=np.int64), np.frombuffer(sizes, dtype=np.int64), given, Side(vectors.unit(given) @ axes.value)
                while kept and sum(len(k[0]) for k in kept.values()) + len(given) > KEPT_ROWS:
                    del kept[next(iter(kept))]
            kept[number] = got
            return got

        for b in batches:
            for r in b.to_pylist():
                sides = [block(r[s], r[f"names_{s}"], r[f"sizes_{s}"], r[f"x_{s}"]) for s in "ab"]
                names, sizes, given, rows = zip(*sides)
                own = r["a"] == r["b"]
                total = [np.zeros(len(x), dtype=np.int64) for x in sizes]
                if own:
                    total[1] = total[0]
                edges: set[tuple[int, int]] = set()
                for i, j, match in ego_join(rows[0], None if own else rows[1], cut, lambda i, j: _cosine(given[0][i], given[1][j])):  # noqa: B023
                    total[0][i] += match @ sizes[1][j]
                    total[1][j] += match.T @ sizes[0][i]
                    edges.update(_forest(match, names[0][i], names[1][j]))
                u = [np.array([e[0] for e in edges], dtype=np.int64)]
                v: list = [e[1] for e in edges]
                w = [np.zeros(len(edges), dtype=np.int64)]
                for k in range(1 if own else 2):
                    some = total[k] > 0
                    u.append(names[k][some])
                    v += [None] * int(some.sum())
                    w.append(total[k][some])
                if len(v):
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(u)), pa.array(v, pa.int64()), pa.array(np.concatenate(w))], names=["u", "v", "w"])

    return both.mapInArrow(join, "u long, v long, w long")


def near_duplicates(rows: DataFrame, cut: float = 0.95, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, n_links, component_id, kept: vectors linked at a cosine of ``cut`` or more."""
    all_rows = vectors.keyed(rows, id_col, vec_col)
    named = base.materialize(all_rows.select("vec_id", "h1", "h2"), "vectors")
    classes = all_rows.where("h1 is not null").groupBy("h1", "h2").agg(F.min("vec_id").alias("first"), F.count("*").alias("n"), F.first("embedding").alias("embedding"))
    classes = base.materialize(classes.withColumn("class", F.monotonically_increasing_id()), "classes")  # numbered once, as written
    found = None
    for d in vectors.sizes(classes):
        part = base.materialize(links(classes.where(F.size("embedding") == d), cut, d), "links")
        found = part if found is None else found.union(part)
    if found is None:
        return named.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    counts = found.where("v is null").groupBy(F.col("u").alias("class")).agg(F.sum("w").alias("w"))
    roots = graph.components(found.where("v is not null").select("u", "v"))
    joined = classes.select("class", "h1", "h2", "first", "n").join(roots, F.col("class") == F.col("node"), "left").select("class", "h1", "h2", "first", "n", F.coalesce("root", "class").alias("root"))
    least = joined.groupBy("root").agg(F.min("first").alias("component_id"))
    told = joined.join(least, "root").join(counts, "class", "left").select("h1", "h2", "component_id", (F.col("n") - 1 + F.coalesce("w", F.lit(0))).alias("n_links")).where("n_links > 0")
    done = named.join(told, ["h1", "h2"], "left").select("vec_id", F.coalesce("n_links", F.lit(0)).alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return done.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def op10_embedding_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All embeddings, linked at a cosine of 0.95."""
    return near_duplicates(base.table(spark, sf_dir, "embeddings"))
