"""Approximate nearest neighbours: a hierarchical k-means tree, searched best bin first.

Method: a tree of centres is fitted to a bounded sample (``vectors.SAMPLE_ROWS`` rows by hash) by k-means, level by
level; every row of the table is then put into the leaf its path of nearest centres ends in.  A query walks the tree
with a priority queue of unvisited nodes, nearest centre first, until it has seen a number of leaves.  That number is
calibrated: it is widened until a set of calibration queries, compared exactly with all rows, is found with the recall
asked for.  Equal vectors are one class that keeps its ``k + 1`` smallest ids, all that any answer can need.

Leaves and the queries that visit them meet in a join on the leaf; rows travel in packed blocks, and a crowded leaf is
many blocks by salt.  The tree is the only thing broadcast and does not grow with the table.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components, or have no id, take no part;
vectors of different sizes have no cosine, each size is a tree of its own; with fewer candidates than k all are returned;
ties go to the smaller id; rows with one id are one candidate, with the best of their scores; an empty table gives no
rows; extra columns are ignored.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import base, vectors

BRANCH, LEAF_ROWS, MIN_SAMPLE_PER_LEAF, KMEANS_ROUNDS = 12, 256, 8, 8
BLOCK, CALIBRATION, RECALL = 2048, 128, 0.97


def _kmeans(x: np.ndarray, k: int, rng) -> tuple[np.ndarray, np.ndarray]:
    centres = x[rng.permutation(len(x))[:k]].copy()
    for _ in range(KMEANS_ROUNDS):
        at = (x @ centres.T - 0.5 * (centres**2).sum(1)).argmax(1)
        for c in range(len(centres)):
            some = x[at == c]
            if len(some):
                centres[c] = some.mean(0)
    at = (x @ centres.T - 0.5 * (centres**2).sum(1)).argmax(1)
    used = np.unique(at)
    return centres[used], np.searchsorted(used, at)


class Tree:
    """Nodes as arrays: children of a node are consecutive; a leaf has none."""

    def __init__(self, sample: np.ndarray, n_leaves: int):
        rng = np.random.Generator(np.random.PCG64(11))
        self.centres: list[np.ndarray | None] = [None]
        self.kids: list[list[int]] = [[]]
        self.leaf_no: list[int] = [-1]
        per_leaf = max(MIN_SAMPLE_PER_LEAF, len(sample) // max(1, n_leaves))
        work = [(0, np.arange(len(sample)))]
        leaves = 0
        while work:
            node, rows = work.pop()
            k = min(BRANCH, len(rows) // per_leaf)
            if k >= 2:
                centres, at = _kmeans(sample[rows], k, rng)
                if len(centres) >= 2:
                    self.centres[node] = centres
                    for c in range(len(centres)):
                        self.centres.append(None)
                        self.kids.append([])
                        self.leaf_no.append(-1)
                        self.kids[node].append(len(self.kids) - 1)
                        work.append((len(self.kids) - 1, rows[at == c]))
                    continue
            self.leaf_no[node] = leaves
            leaves += 1
        self.n_leaves = leaves

    def assign(self, x: np.ndarray) -> np.ndarray:
        """The leaf each row's path of nearest centres ends in."""
        out = np.zeros(len(x), dtype=np.int64)
        work = [(0, np.arange(len(x)))]
        while work:
            node, rows = work.pop()
            centres = self.centres[node]
            if centres is None:
                out[rows] = self.leaf_no[node]
                continue
            at = (x[rows] @ centres.T - 0.5 * (centres**2).sum(1)).argmax(1)
            work += [(kid, rows[at == c]) for c, kid in enumerate(self.kids[node]) if (at == c).any()]
        return out

    def walk(self, q: np.ndarray, most: int, held: dict[int, int] | None = None, least: int = 0) -> list[int]:
        """Leaves in best-bin-first order, ``most`` of them; more until they hold ``least`` ids, if ``held`` says how many
        each holds."""
        queue, seen, ids = [(0.0, 0)], [], 0
        while queue and (len(seen) < most or held is not None and ids < least):
            _, node = heapq.heappop(queue)
            centres = self.centres[node]
            if centres is None:
                seen.append(self.leaf_no[node])
                ids += held.get(seen[-1], 0) if held else 0
                continue
            for kid, d in zip(self.kids[node], ((centres - q) ** 2).sum(1).tolist()):
                heapq.heappush(queue, (d, kid))
        return seen


def _best(q: np.ndarray, x: np.ndarray, scores: np.ndarray, ids: list[np.ndarray], k: int) -> list[tuple[float, int]]:
    """The k best (score, id) of classes, ties to the smaller id.  ``scores`` come from a matrix product, whose last digits
    depend on its shape, so that those that could be among the best are summed again, each by itself."""
    if len(scores) > k:
        some = np.flatnonzero(scores >= np.partition(scores, len(scores) - k)[len(scores) - k] - 1e-12)
    else:
        some = np.arange(len(scores))
    again = (x[some] * q).sum(axis=1)
    return sorted(((float(s), int(v)) for s, i in zip(again, some) for v in ids[i]), key=lambda x: (-x[0], x[1]))[:k]


_LEAF_BLOCK = "leaf long, salt long, ids binary, counts binary, x binary"


def _bundle(rows: DataFrame) -> DataFrame:
    """(leaf, salt, ids array<long>, embedding), sorted by leaf and salt -> a packed block of each."""

    def run(batches):
        base.release()
        held: list = []
        now = None

        def out():
            ids, xs = zip(*held)
            flat = np.array([v for i in ids for v in i], dtype=np.int64)
            row = (*now, flat.tobytes(), np.array([len(i) for i in ids], dtype=np.int64).tobytes(), np.stack(xs).astype("<f8").tobytes())
            kinds = (pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, kinds)], names=[f.split()[0] for f in _LEAF_BLOCK.split(", ")])

        for b in batches:
            if not b.num_rows:
                continue
            for leaf, salt, ids, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), vectors.matrix(b.column(3))):
                if held and now != (leaf, salt):
                    yield out()
                    held = []
                now = (leaf, salt)
                held.append((ids, v))
        if held:
            yield out()

    return rows.mapInArrow(run, _LEAF_BLOCK)


def search(rows: DataFrame, queries: DataFrame, k: int = 5, recall: float = RECALL, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: for each row of ``queries`` the ``k`` nearest rows found, without itself."""
    spark = rows.sparkSession
    base.ship(spark)
    all_rows = vectors.keyed(rows, id_col, vec_col).where("h1 is not null and vec_id is not null")
    # the k + 1 smallest ids of each class; a hot class sends no more than that from each task
    ranked = all_rows.withColumn("r", F.row_number().over(W.partitionBy("h1", "h2").orderBy("vec_id"))).where(F.col("r") <= k + 1)
    classes = ranked.groupBy("h1", "h2").agg(F.sort_array(F.collect_set("vec_id")).alias("ids"), F.first("embedding").alias("embedding"))
    classes = base.materialize(classes.withColumn("class", F.monotonically_increasing_id()), "classes")  # numbered once, as written
    asked = vectors.keyed(queries, id_col, vec_col).where("h1 is not null and vec_id is not null").select("vec_id", "h1", "h2")
    asked = base.materialize(asked.join(classes.select("h1", "h2", "class"), ["h1", "h2"]).select("vec_id", "class"), "queries")
    order = [F.desc("score"), F.asc("near")]
    out = None
    for d in vectors.sizes(classes):
        found = _search(classes.where(F.size("embedding") == d), asked, d, k, recall)
        found = found.withColumn("r", F.row_number().over(W.partitionBy("class").orderBy(*order))).where(F.col("r") <= k + 1)
        found = found.groupBy("class").agg(F.collect_list(F.struct("near", "score")).alias("near"))  # k + 1 of each
        out = found if out is None else out.union(found)
    if out is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    out = asked.join(out, "class").select(F.col("vec_id").alias("query_id"), F.explode("near").alias("x")).where("x.near <> query_id")
    out = out.groupBy("query_id", F.col("x.near").alias("near")).agg(F.max("x.score").alias("score"))  # an id may stand for several vectors
    out = out.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy(*order))).where(F.col("rank") <= k)
    return out.select("query_id", "rank", F.col("near").alias("vec_id"), "score")


def _search(classes: DataFrame, asked: DataFrame, d: int, k: int, recall: float) -> DataFrame:
    """class, near, score: for each class of ``asked``, of size ``d``, candidates with the k + 1 best among them."""
    spark = classes.sparkSession
    n = classes.count()
    sample = vectors.sample(classes)
    tree = Tree(sample, max(1, n // LEAF_ROWS))
    sent = spark.sparkContext.broadcast(tree)

    def place(batches):
        base.release()
        for b in batches:
            if b.num_rows:
                leaf = sent.value.assign(vectors.unit(vectors.matrix(b.column(2))))
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(leaf)], names=["class", "ids", "embedding", "leaf"])

    placed = base.materialize(classes.select("class", "ids", "embedding").mapInArrow(place, "class long, ids array<long>, embedding array<double>, leaf long"), "placed")
    visits = calibrate(placed, tree, sample, k, recall)
    sizes = placed.groupBy("leaf").agg(F.count("*").alias("n"), F.sum(F.size("ids")).alias("ids"))
    known = sizes.collect()  # a row per leaf: bounded by the tree
    told_leaves = spark.sparkContext.broadcast(({r["leaf"]: r["ids"] for r in known}, {r["leaf"]: -(-r["n"] // BLOCK) for r in known}))
    # a crowded leaf is dealt into several blocks; a query that visits it meets each of them
    salted = placed.join(F.broadcast(sizes.select("leaf", "n")), "leaf").withColumn("salt", F.pmod(F.xxhash64("class"), F.ceil(F.col("n") / BLOCK)))
    blocks = _bundle(salted.repartition("leaf", "salt").sortWithinPartitions("leaf", "salt").select("leaf", "salt", "ids", "embedding"))

    def ask(batches):
        held, parts = told_leaves.value
        for b in batches:
            if not b.num_rows:
                continue
            x = vectors.unit(vectors.matrix(b.column(1)))
            names = b.column(0).to_numpy(zero_copy_only=False)
            by: dict[int, list[int]] = {}
            for i, q in enumerate(x):
                for leaf in sent.value.walk(q, visits, held, k + 2):
                    by.setdefault(leaf, []).append(i)
            sets = [(leaf, salt, r[at : at + BLOCK]) for leaf, r in by.items() for salt in range(parts.get(leaf, 0)) for at in range(0, len(r), BLOCK)]
            yield pa.RecordBatch.from_arrays(
                [pa.array([s[0] for s in sets], pa.int64()), pa.array([s[1] for s in sets], pa.int64()), pa.array([names[s[2]].tobytes() for s in sets], pa.binary()), pa.array([x[s[2]].astype("<f8").tobytes() for s in sets], pa.binary())],
                names=["leaf", "salt", "q_names", "q_x"],
            )

    wanted = classes.join(asked.select("class").distinct(), "class", "left_semi").select("class", "embedding")
    met = blocks.join(wanted.mapInArrow(ask, "leaf long, salt long, q_names binary, q_x binary"), ["leaf", "salt"]).select("q_names", "q_x", "ids", "counts", "x")

    def compare(batches):
        best: dict[int, list[tuple[float, int]]] = {}
        for b in batches:
            for r in b.to_pylist():
                names = np.frombuffer(r["q_names"], dtype=np.int64)
                ends = np.cumsum(np.frombuffer(r["counts"], dtype=np.int64))
                ids = np.split(np.frombuffer(r["ids"], dtype=np.int64), ends[:-1])
                q, x = np.frombuffer(r["q_x"], dtype="<f8").reshape(-1, d), vectors.unit(np.frombuffer(r["x"], dtype="<f8").reshape(-1, d))
                for name, row, s in zip(names.tolist(), q, q @ x.T):
                    best[name] = sorted(best.get(name, []) + _best(row, x, s, ids, k + 1), key=lambda x: (-x[0], x[1]))[: k + 1]
                if len(best) > 50_000:
                    yield told(best)
                    best = {}
        yield told(best)

    def told(best):
        flat = [(q, i, s) for q, xs in best.items() for s, i in xs]
        return pa.RecordBatch.from_arrays([pa.array([f[0] for f in flat], pa.int64()), pa.array([f[1] for f in flat], pa.int64()), pa.array([f[2] for f in flat], pa.float64())], names=["class", "near", "score"])

    return met.mapInArrow(compare, "class long, near long, score double")


def calibrate(placed: DataFrame, tree: Tree, sample: np.ndarray, k: int, recall: float) -> int:
    """The number of leaves to visit so that calibration queries find ``recall`` of their true neighbours.

    The queries (``CALIBRATION`` rows of the sample) are compared with every class, each task keeping the best k + 1
    and their leaves; the driver gets those few rows per task.
    """
    spark = placed.sparkSession
    queries = sample[np.linspace(0, len(sample) - 1, min(CALIBRATION, len(sample))).astype(int)]
    sent = spark.sparkContext.broadcast(queries)
    keep = k + 1

    def run(batches):
        q = sent.value
        top_s, top_l = np.zeros((len(q), 0)), np.zeros((len(q), 0), dtype=np.int64)
        for b in batches:
            if b.num_rows:
                got = q @ vectors.unit(vectors.matrix(b.column(0))).T
                s = np.concatenate([top_s, got], axis=1)
                leaf = np.concatenate([top_l, np.broadcast_to(b.column(1).to_numpy(zero_copy_only=False), got.shape)], axis=1)
                at = np.argsort(-s, axis=1, kind="stable")[:, :keep]
                top_s, top_l = np.take_along_axis(s, at, 1), np.take_along_axis(leaf, at, 1)
        which = np.repeat(np.arange(len(q)), top_s.shape[1])
        yield pa.RecordBatch.from_arrays([pa.array(which, pa.int32()), pa.array(top_s.ravel()), pa.array(top_l.ravel())], names=["q", "s", "leaf"])

    each = placed.select("embedding", "leaf").mapInArrow(run, "q int, s double, leaf long")
    best = each.withColumn("r", F.row_number().over(W.partitionBy("q").orderBy(F.desc("s"), "leaf"))).where(F.col("r") <= keep).collect()
    steps = []
    order = [{leaf: i for i, leaf in enumerate(tree.walk(q, tree.n_leaves), 1)} for q in queries]
    for r in best:
        if r["r"] > 1:  # the query itself comes first
            steps.append(order[r["q"]][r["leaf"]])
    if not steps:
        return tree.n_leaves
    steps.sort()
    return steps[min(len(steps) - 1, int(np.ceil(recall * len(steps))) - 1)]


def op5_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest of all embeddings for each whose id is divisible by 50."""
    rows = base.table(spark, sf_dir, "embeddings")
    return search(rows, rows.where(F.col("vec_id") % 50 == 0))
