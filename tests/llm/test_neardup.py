from __future__ import annotations

import re

import numpy as np

from reclink.llm import graph, neardup

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute(rows, size, threshold=80):
    """{doc_id: (set size, component)} by comparing every pair."""
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = {tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1))} if w else set()
    ids = sorted(sets)
    up = {i: i for i in ids}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for x, i in enumerate(ids):
        for j in ids[:x]:
            a, b = sets[i], sets[j]
            if a and b and min(len(a), len(b)) * 100 >= threshold * max(len(a), len(b)) and 100 * len(a & b) >= threshold * len(a | b):
                ri, rj = sorted((root(i), root(j)))
                up[rj] = ri
    return {i: (len(sets[i]), root(i)) for i in ids}


def found(df):
    return {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in df.collect()}


def test_whole_table_equals_brute_force(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    got = neardup.op9_neardup(spark, small)
    assert found(got) == brute([(r["doc_id"], r["text"]) for r in docs.collect()], 2)
    assert got.where("kept <> (doc_id = component_id)").count() == 0


def test_edges(spark):
    long = " ".join(f"w{i}" for i in range(3000))
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "one"), (5, "ONE"), (6, "a b c"), (7, "A  b\nC"), (8, long), (9, long + " tail"), (10, "é x y"), (11, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "'x' as class", "1 as root", "'k' as key", "0 as first")
    assert found(neardup.link(docs, 2)) == brute(rows, 2)
    assert neardup.link(docs.limit(0), 2).count() == 0


def test_default_takes_five_words(spark):
    rows = [(i, " ".join(f"w{(k * 7) % 50}" for k in range(40)) + f" end{i % 2}") for i in range(6)]
    assert found(neardup.link(spark.createDataFrame(rows, "doc_id long, text string"))) == brute(rows, 5)


def test_chain_of_near_copies(spark):
    """A chain whose ends are unlike each other is still one component."""
    words = [f"w{i}" for i in range(200)]
    rows = [(100 + k, " ".join(words[6 * k : 6 * k + 80])) for k in range(18)]
    assert found(neardup.link(spark.createDataFrame(rows, "doc_id long, text string"), 2)) == brute(rows, 2)


def test_crowded_bucket_with_outliers(spark):
    """A large group of near copies and many texts just too far from it, each of which may have one partner in it."""
    rng = np.random.default_rng(12)
    base_words = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(260):
        words = list(base_words)
        for p in rng.choice(120, int(rng.integers(1, 13)), replace=False):
            words[p] = f"x{rng.integers(0, 40)}" if i % 3 else f"y{i}-{p}"
        rows.append((1000 + i, " ".join(words)))
    for i in range(0, 260, 9):  # near an outlier only
        words = rows[i][1].split()
        words[int(rng.integers(0, 120))] = f"z{i}"
        rows.append((5000 + i, " ".join(words)))
    want = brute(rows, 2)
    sizes = sorted(__import__("collections").Counter(c for _, c in want.values()).values())
    assert sizes[-1] > 40 and sum(n == 1 for n in sizes) > 10 and any(1 < n < 40 for n in sizes)
    assert found(neardup.link(spark.createDataFrame(rows, "doc_id long, text string"), 2)) == want


def test_repeated_rows(spark):
    rows = [(1, "a b c d"), (1, "a b c d"), (2, "a b c d"), (3, "q r s")]
    got = sorted((r["doc_id"], r["component_id"]) for r in neardup.link(spark.createDataFrame(rows, "doc_id long, text string"), 2).collect())
    assert got == [(1, 1), (1, 1), (2, 1), (3, 3)]


def test_registers_merge_and_estimate():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 1 << 63, 900, dtype=np.uint64)
    a, b = x[:800], x[100:]
    ka, kb = neardup.registers(a), neardup.registers(b)
    assert (neardup.registers(x) == np.maximum(ka, kb)).all()
    est = neardup.likeliest(ka[None], kb[None], np.array([800.0]), np.array([800.0]))[0]
    assert abs(est - 700 / 900) < 0.12


def test_components(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (101, 100), (7, 7)]
    got = {r["node"]: r["root"] for r in graph.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 1 for i in range(1, 41)}, 100: 100, 101: 100}
    assert graph.components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_components_of_long_chains(spark):
    import random

    n = 500
    shuffled = random.Random(5).sample(range(1, n + 1), n)
    falling = [1000, *range(1000 + n - 1, 1000, -1)]
    edges = [e for c in (shuffled, falling) for e in zip(c, c[1:])]
    got = {r["node"]: r["root"] for r in graph.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 1 for i in shuffled}, **{i: 1000 for i in falling}}
