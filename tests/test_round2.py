"""What the findings of round 2 were about, each on inputs made for it."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest

from reclink.operators import baselines, kernel, linkage, prune
from reclink.plans import linkqueries, tablequeries
from reclink.streaming import streamqueries


def against_sql(df, con, sql: str) -> None:
    """The same rows from Spark and from DuckDB."""
    r = con.execute(sql)
    names = [x[0] for x in r.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(map(repr, df.select(*names).collect())) == sorted(map(repr, df.sparkSession.createDataFrame(r.fetchall(), df.select(*names).schema).collect()))


def test_scalar_arrays_rounds_float_products(spark, tmp_path):
    """0.10499999672174454 times 100 is 10.5 as a float and less as a double."""
    spark.createDataFrame([(1, [0.10499999672174454, 0.2]), (2, [-0.10499999672174454]), (3, [])], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from '{tmp_path}/embeddings.parquet/*.parquet'")
    got = tablequeries.QUERIES["scalar_arrays"](spark, str(tmp_path))
    assert got.where("vec_id = 1").first().s == 31
    against_sql(got, con, tablequeries.ORACLES["scalar_arrays"])


def random_words(rng, n: int) -> list[np.ndarray]:
    """Words of 50, 40 and 20 bits, about as full as filters are."""
    return [((rng.random((n, w)) < p).astype(np.int64) << np.arange(w)).sum(1) for w, p in ((50, 0.6), (40, 0.33), (20, 0.4))]


@pytest.mark.parametrize("lo", [7000, 9000])
def test_kernel_finds_all_pairs(lo):
    rng = np.random.default_rng(1)
    left, right = random_words(rng, 700), random_words(rng, 5000)
    for x, y in zip(left, right):
        y[:300] = x[:300] ^ (1 << 3)
        x[0] = y[0] = y[1] = 0  # no bits at all
    h = sum(np.bitwise_count(x[:, None] & y[None, :]).astype(np.int64) for x, y in zip(left, right))
    a, b = (sum(np.bitwise_count(w).astype(np.int64) for w in side) for side in (left, right))
    total = a[:, None] + b[None, :]
    i, j = np.nonzero((20000 * h >= lo * total) & (total > 0))
    want = sorted(zip(i, j, h[i, j], a[i], b[j]))
    assert len(want) >= 250
    sides = [kernel.Side(np.arange(len(s[0])), kernel.pack(s, (50, 40, 20))) for s in (left, right)]
    got = [row for part in kernel.pairs(*sides, lo) for row in zip(*part)]
    assert sorted(got) == want


def test_dense_kernel_holds_no_whole_side(spark):
    """512 rows against 100,000 once took 400 MB for each array of pairs."""
    import tracemalloc

    rng = np.random.default_rng(2)
    sides = [kernel.Side(np.arange(n), kernel.pack(random_words(rng, n), (50, 40, 20))) for n in (64, 100_000)]
    tracemalloc.start()
    for _ in kernel.pairs(*sides, 9000):
        pass
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 20_000_000


def as_rows(spark, words: list[np.ndarray], first: int = 0):
    ones = sum(np.bitwise_count(w).astype(np.int64) for w in words)
    rows = zip(range(first, first + len(ones)), *(w.tolist() for w in words), ones.tolist())
    return spark.createDataFrame(list(rows), "id long, w_name long, w_birth long, w_city long, ones int").selectExpr("*", "cast(null as string) as block", "7 as has")


def test_candidates_are_counted_without_pairs(spark, monkeypatch):
    rng = np.random.default_rng(3)
    left, right = random_words(rng, 500), random_words(rng, 400)
    a, b = (sum(np.bitwise_count(w).astype(np.int64) for w in s) for s in (left, right))
    band = (a[:, None] * 9000 <= b[None, :] * 11000) & (b[None, :] * 9000 <= a[:, None] * 11000)
    most = sum(np.minimum(np.bitwise_count(x)[:, None], np.bitwise_count(y)[None, :]).astype(np.int64) for x, y in zip(left, right))
    fields = band & (20000 * most >= 9000 * (a[:, None] + b[None, :]))
    monkeypatch.setattr(linkage, "salted", None)  # what joined the rows themselves
    got = {r.way: r.candidates for r in prune.candidates(as_rows(spark, left), as_rows(spark, right)).collect()}
    assert got == {"exhaustive": 200_000, "length": band.sum(), "fields": fields.sum()}
    none = {r.way: r.candidates for r in prune.candidates(as_rows(spark, left), as_rows(spark, right).where("id < 0")).collect()}
    assert none == {"exhaustive": 0, "length": 0, "fields": 0}


@pytest.mark.parametrize("name", ["quality_coexistence", "abbreviation_scores", "suggest_width"])
def test_query_reads_given_tables(spark, tiny, name):
    assert linkqueries.QUERIES[name](spark, tiny)._jdf.queryExecution().optimizedPlan().collectLeaves().mkString(",").count("InMemoryRelation") > 0


@pytest.mark.parametrize("name", ["stream_sessions", "stream_once", "stream_state"])
def test_streams_leave_no_rows_with_the_driver(spark, tiny, name):
    got = streamqueries.QUERIES[name](spark, tiny)
    assert got.inputFiles()  # files, not a table in the driver's memory
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{tiny}/events.parquet'")
    against_sql(got, con, streamqueries.ORACLES[name])


def test_kernel_serves_wildcard_linkage(spark, tiny, monkeypatch):
    """Each policy, by cells of a few rows, gives what the broadcast join does; no grid of joins is made."""
    l, r = linkqueries.registry(spark, tiny).persist(), linkqueries.admitted(spark, tiny).persist()
    monkeypatch.setattr(linkage, "grid", None)
    monkeypatch.setattr(kernel, "CELL_ROWS", 60)
    for policy in ("default", "empty", "pairwise_drop"):
        run = lambda **kw: sorted(map(tuple, linkage.probabilistic(l, r, missing="wildcard", policy=policy, lo=8000, **kw).collect()))  # noqa: E731, B023
        want = run(strategy="broadcast")
        assert want and run(strategy="shuffle") == want
        with monkeypatch.context() as m:
            m.setattr(linkage, "KERNEL_PRODUCT", 0)
            assert run() == want


def test_prefixes_meet_in_the_kernel(spark, tiny, monkeypatch):
    l, r = linkqueries.registry(spark, tiny).persist(), linkqueries.admitted(spark, tiny).persist()
    want = sorted(map(tuple, baselines.exhaustive(l, r).collect()))
    monkeypatch.setattr(linkage, "salted", None)  # what joined rows on positions
    monkeypatch.setattr(kernel, "CELL_ROWS", 60)
    assert sorted(map(tuple, prune.by_prefix(l, r).collect())) == want


def test_plaintext_intersects_grams_of_near_pairs_only(spark):
    """Of 3000 times 3000 pairs of one block, grams are intersected for the few that signatures leave."""
    rng = np.random.default_rng(4)
    name = lambda i: "".join(rng.choice(list("ABCDEFGHIJKLMNOPQRSTUVWXYZ"), 24))  # noqa: E731, ARG005
    names = [name(i) for i in range(3000)]
    left = spark.createDataFrame([(i, n, "19700101", "X") for i, n in enumerate(names)] + [(9000, "", "", "X"), (9001, names[0], "19700101", None)], "id long, name string, birth string, city string")
    right = spark.createDataFrame([(i, n[:-1] + "?", "19700101", "X") for i, n in enumerate(names)] + [(9000, "", "", "X")], "id long, name string, birth string, city string")
    found = baselines.plaintext(left, right, ["name", "birth"])
    assert {(r.id_l, r.id_r) for r in found.collect()} == {(i, i) for i in range(3000)}
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan


def test_greedy_deletes_what_it_no_longer_reads(spark, monkeypatch):
    chain = [(i + d, i, 500 - 2 * i - d) for i in range(12) for d in (0, 1)]
    p, gone = spark.createDataFrame(chain, "id_l long, id_r long, score long"), []
    monkeypatch.setattr(linkage.shared, "discard", lambda df, real=linkage.shared.discard: (gone.append(df), real(df)))
    assert linkage.assign(p, "greedy").count() == 12
    assert len(gone) >= 6


@pytest.mark.parametrize("most", [linkage.BROADCAST_ROWS, 10])
def test_block_by_block_has_all_pairs_in_runs(spark, monkeypatch, most):
    """Rows of mixed blocks, as ``dice_variants`` once wrote them, take half as many bytes again in a file."""
    from pyspark.sql import functions as F

    monkeypatch.setattr(linkage, "BROADCAST_ROWS", most)
    monkeypatch.setattr(linkage, "BLOCK_PAIRS", 1000)
    side = lambda n: spark.range(n).select("id", F.when(F.col("id") % 7 > 0, (F.col("id") % 7).cast("string")).alias("block")).repartition(3)
    rows = linkage.block_by_block(side(210), side(91)).select(F.spark_partition_id().alias("p"), F.col("l.id").alias("i"), F.col("r.id").alias("j"), F.col("l.block").alias("b")).collect()
    assert sorted((r.i, r.j) for r in rows) == sorted((i, j) for i in range(210) for j in range(91) if i % 7 == j % 7 > 0)
    if most > 91:
        parts = {r.p for r in rows}
        assert len(parts) > 2 and len({(r.p, r.b) for r in rows}) < len(parts) + 6  # adjacent parts share a block at most
        runs = [(r.p, r.i) for r in rows]
        assert sum(x != y for x, y in zip(runs, runs[1:])) + 1 == 180
        assert max(sum(r.p == p for r in rows) for p in parts) < 2000


def test_dice_variants_equal_sql(spark, tiny):
    con = duckdb.connect()
    for t in ("customer", "nation", "orders", "events", "documents"):
        con.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    got = linkqueries.QUERIES["dice_variants"](spark, tiny)
    assert "round(" not in got._jdf.queryExecution().optimizedPlan().toString()  # a decimal number of each value
    against_sql(got, con, linkqueries.ORACLES["dice_variants"])


@pytest.mark.parametrize("lo", [7000, 9000])
def test_rows_of_one_last_word_are_compared_with_few(monkeypatch, lo):
    """Files of bit lines were compared in full, although most left rows have the default city and few births."""
    rng = np.random.default_rng(3)
    left, right = random_words(rng, 1200), random_words(rng, 3000)
    for w in (1, 2):
        left[w][:1000] = left[w][np.arange(1000) % 40]
    right[0][:400] = left[0][:400] ^ 1
    for w in (1, 2):
        right[w][:300] = left[w][:300]
    left[0][1100] = left[1][1100] = left[2][1100] = 0  # no bits at all
    sides = [kernel.Side(np.arange(len(s[0])), kernel.pack(s, (50, 40, 20))) for s in (left, right)]
    rows = lambda found: sorted(row for part in found for row in zip(*part))
    want, whole, met = rows(kernel.pairs(*sides, lo)), kernel.pairs, []
    assert len(want) >= 300

    def counted(l, r, lo):
        met.append(len(l.ids) * len(r.ids))
        return whole(l, r, lo)

    monkeypatch.setattr(kernel, "pairs", counted)
    assert rows(kernel.pairs_by_word(*sides, lo)) == want
    assert rows(kernel.pairs_by_word(sides[0].take(np.arange(0)), sides[1], lo)) == []
    assert rows(kernel.pairs_by_word(sides[0], sides[1].take(np.arange(0)), lo)) == []
    if lo == 9000:
        assert sum(met) < 0.5 * 1200 * 3000
