from __future__ import annotations

import numpy as np

from reclink.llm import ann, embdup, vectors


def clouds(n_groups=40, per=12, d=16, seed=3, spread=0.06):
    rng = np.random.default_rng(seed)
    x = np.repeat(rng.normal(size=(n_groups, d)), per, axis=0)
    return x + rng.normal(size=x.shape) * spread * np.repeat(rng.uniform(0.3, 3, n_groups), per)[:, None]


ODD = [(9001, None), (9002, []), (9003, [0.0] * 16), (9004, [float("nan")] + [1.0] * 15), (9005, [None] + [1.0] * 15), (9006, [float("inf")] * 16), (9007, [1.0, 2.0])]


def frame(spark, rows, kind="float"):
    return spark.createDataFrame([(i, v if v is None else [None if c is None else float(c) for c in v]) for i, v in rows], f"vec_id long, embedding array<{kind}>").selectExpr("*", "1 as class", "2 as n", "'x' as leaf")


def brute_links(rows, cut):
    good = [(i, np.array(v, dtype=float)) for i, v in rows if v is not None and len(v) == 16 and all(c is not None and np.isfinite(c) for c in v) and any(v)]
    x = np.stack([v for _, v in good])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = x @ x.T >= cut
    np.fill_diagonal(near, False)
    ids = [i for i, _ in good]
    comp = list(ids)
    while True:
        new = [min([comp[r], *(comp[c] for c in np.flatnonzero(near[r]))]) for r in range(len(ids))]
        if new == comp:
            break
        comp = new
    out = {i: (0, i) for i, _ in rows}
    out.update({i: (int(near[r].sum()), comp[r]) for r, i in enumerate(ids)})
    return out


def links_of(df):
    return {r["vec_id"]: (r["n_links"], r["component_id"]) for r in df.collect()}


def test_links_equal_brute_force(spark):
    x = clouds().astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(5000 + i, x[3].tolist()) for i in range(30)] + [(6000, (x[7] * 3).tolist())] + ODD
    want = brute_links(rows, 0.95)
    assert sum(v[0] > 0 for v in want.values()) > 100
    assert links_of(embdup.near_duplicates(frame(spark, rows))) == want


def test_links_with_small_blocks(spark):
    x = clouds(seed=5)
    classes = spark.createDataFrame([(i, 1, v.tolist()) for i, v in enumerate(x)], "class long, n long, embedding array<double>")
    got = embdup.links(classes, 0.95, 16, block=40).where("v is null").groupBy("u").sum("w").collect()
    want = {i: v[0] for i, v in brute_links(list(enumerate(x.tolist())), 0.95).items() if v[0]}
    assert {r[0]: r[1] for r in got} == want


def test_ego_join_equals_all_pairs():
    x = vectors.unit(clouds(60, 10, 12, seed=9))
    x = x[np.lexsort(np.floor(x[:, ::-1] / 0.3).T)]
    y = x[::3]
    full = np.zeros((len(x), len(y)), dtype=bool)
    for i, j, m in embdup.ego_join(x, y, 0.9):
        full[np.ix_(i, j)] |= m
    assert (full == (x @ y.T >= 0.9)).all()
    own = np.zeros((len(x), len(x)), dtype=bool)
    for i, j, m in embdup.ego_join(x, None, 0.9):
        assert not own[np.ix_(i, j)][m].any()
        own[np.ix_(i, j)] |= m
    assert ((own | own.T) == ((x @ x.T >= 0.9) & ~np.eye(len(x), dtype=bool))).all()


def test_join_skips_what_is_far():
    """Many clouds: most whole products are never taken, and no match is lost."""
    x = clouds(2500, 8, 32, seed=2, spread=0.03)
    x = vectors.unit(x) @ embdup.principal_axes(vectors.unit(x), 32)
    x = x[np.lexsort(np.floor(x[:, 8 - 1 :: -1] / 0.16).T)]
    seen, links = [0, 0], 0
    for i, j, m in embdup.ego_join(x, None, 0.95, seen=seen):
        links += int(m.sum())
    want = sum(int((x[at : at + 2000] @ x.T >= 0.95).sum()) for at in range(0, len(x), 2000))
    assert links == (want - len(x)) // 2 and len(x) == 20_000
    assert seen[0] == len(x) ** 2 and seen[1] < 0.1 * seen[0]


def test_blocks_apart_never_meet(spark):
    """Vectors around far poles: blocks of different poles are not joined."""
    rng = np.random.default_rng(6)
    poles = vectors.unit(rng.normal(size=(6, 16)))
    x = vectors.unit(np.repeat(poles, 60, axis=0) + rng.normal(size=(360, 16)) * 0.02)
    blocks = spark.createDataFrame([(n, x[60 * n : 60 * n + 60].min(0).tolist(), x[60 * n : 60 * n + 60].max(0).tolist()) for n in range(6)], "block long, lo array<double>, hi array<double>")
    assert sorted((r["a"], r["b"]) for r in embdup._meet(blocks, 0.95).collect()) == [(n, n) for n in range(6)]


def test_sizes_are_joined_each_by_itself(spark):
    x = clouds(6, 10, 16, seed=4).tolist()
    rows = [(i, v) for i, v in enumerate(x)] + [(1000 + i, v[:12]) for i, v in enumerate(x)]
    got = links_of(embdup.near_duplicates(frame(spark, rows, "double")))
    assert {i: v for i, v in got.items() if i < 1000} == {i: v for i, v in brute_links(rows, 0.95).items() if i < 1000}
    assert any(v[0] for i, v in got.items() if i >= 1000) and all(v[1] >= 1000 for i, v in got.items() if i >= 1000)
    found = answers(ann.search(frame(spark, rows, "double"), frame(spark, [rows[0], rows[60]], "double")))
    assert all((v >= 1000) == (q >= 1000) for q, near in found.items() for v, _ in near) and {len(v) for v in found.values()} == {5}


def test_links_on_given_table(spark, tiny):
    rows = [(r[0], r[1]) for r in spark.read.parquet(f"{tiny}/embeddings.parquet").select("vec_id", "embedding").collect()]
    got = links_of(embdup.op10_embedding_neardup(spark, tiny))
    x = vectors.unit(np.array([v for _, v in rows], dtype=float))
    n = (x @ x.T >= 0.95).sum(1) - 1
    assert {i: v[0] for i, v in got.items()} == {i: int(c) for (i, _), c in zip(rows, n)}


def test_empty_tables(spark):
    none = frame(spark, ODD)
    assert links_of(embdup.near_duplicates(none.limit(0))) == {}
    assert ann.search(none.limit(0), none.limit(0)).count() == 0
    bad = none.where("vec_id < 9007")
    assert links_of(embdup.near_duplicates(bad)) == {i: (0, i) for i, _ in ODD[:-1]}
    assert ann.search(bad, bad).count() == 0


def brute_near(rows, queries, k=5):
    ids = np.array([i for i, _ in rows])
    x = vectors.unit(np.array([v for _, v in rows], dtype=float))
    out = {}
    for q in queries:
        s = x @ x[list(ids).index(q)]
        out[q] = sorted(((-float(s[i]), int(v)) for i, v in enumerate(ids) if v != q))[:k]
    return out


def answers(df):
    got: dict = {}
    for r in sorted(df.collect(), key=lambda r: (r["query_id"], r["rank"])):
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
        assert r["rank"] == len(got[r["query_id"]])
    return got


def test_recall_on_given_table(spark, small):
    rows = [(r[0], r[1]) for r in spark.read.parquet(f"{small}/embeddings.parquet").select("vec_id", "embedding").collect()]
    got = answers(ann.op5_ann(spark, small))
    want = brute_near(rows, [i for i, _ in rows if i % 50 == 0])
    assert got.keys() == want.keys() and all(len(v) == 5 for v in got.values())
    hit = sum(len({i for i, _ in got[q]} & {i for _, i in want[q]}) for q in want)
    assert hit >= 0.9 * 5 * len(want)
    for q in want:
        exact = {i: -s for s, i in want[q]}
        assert all(abs(s - exact.get(i, s)) < 1e-12 for i, s in got[q])


def test_recall_where_leaves_are_skipped(spark):
    """Enough vectors that a query sees a small part of the leaves, measured against all of them."""
    x = clouds(700, 12, 16, seed=21, spread=0.25).astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    calls = []
    plain = ann.calibrate
    try:
        ann.calibrate = lambda placed, tree, *a: calls.append((plain(placed, tree, *a), tree.n_leaves)) or calls[-1][0]
        got = answers(ann.search(frame(spark, rows), frame(spark, rows[::50])))
    finally:
        ann.calibrate = plain
    (visits, leaves), = calls
    assert visits < leaves / 2
    want = brute_near(rows, [i for i, _ in rows[::50]])
    assert sum(len({i for i, _ in got[q]} & {i for _, i in want[q]}) for q in want) >= 0.9 * 5 * len(want)
    exact = {q: {i: -s for s, i in w} for q, w in want.items()}
    assert all(abs(s - exact[q].get(i, s)) < 1e-12 for q, near in got.items() for i, s in near)


def test_a_walk_goes_on_until_leaves_hold_enough():
    x = vectors.unit(clouds(40, 12, 8, seed=1))
    tree = ann.Tree(x, 40)
    held = dict(zip(*np.unique(tree.assign(x), return_counts=True)))
    assert len(tree.walk(x[0], 1)) == 1
    some = tree.walk(x[0], 1, held, 60)
    assert sum(held[leaf] for leaf in some) >= 60 > sum(held[leaf] for leaf in some[:-1])


def test_copies_and_ties(spark):
    x = clouds(12, 30, 16, seed=8).astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(5000 + i, x[50].tolist()) for i in range(40)]
    got = answers(ann.search(frame(spark, rows + ODD), frame(spark, [r for r in rows if r[0] % 50 == 0])))
    assert [i for i, _ in got[50]] == [5000, 5001, 5002, 5003, 5004]
    assert [i for i, _ in got[5000]] == [50, 5001, 5002, 5003, 5004]
    few = rows[:4]
    assert {q: [i for i, _ in v] for q, v in answers(ann.search(frame(spark, few), frame(spark, few[:1]))).items()} == {0: [i for _, i in brute_near(few, [0])[0]]}
