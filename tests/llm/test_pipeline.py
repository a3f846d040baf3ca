from __future__ import annotations

import corpus_pipeline as cp
from reclink.llm import base, packing, secrets

from .test_neardup import brute
from .test_tokens import check_pieces


def test_stages_on_given_table(spark, tiny):
    docs = base.table(spark, tiny, "documents")
    columns = docs.columns
    assert [n for n, _ in cp.STAGES] == ["quality", "language", "neardup", "secrets", "packing"]
    steps = [docs]
    for name, stage in cp.STAGES:
        steps.append(base.materialize(stage(spark, steps[-1], tiny), f"test-{name}"))
    assert all(s.columns == columns for s in steps[:-1])
    rows = [{r["doc_id"]: r["text"] for r in s.select("doc_id", "text").collect()} for s in steps[:-1]]
    assert all(set(b) <= set(a) for a, b in zip(rows, rows[1:]))
    good = {r["doc_id"] for r in base.table(spark, tiny, "labels").where("quality = 1").collect()}
    assert len(good & set(rows[1])) >= 0.97 * len(good & set(rows[0]))  # clean documents stay
    want = brute(list(rows[2].items()), 5)
    assert set(rows[3]) == {i for i, (_, c) in want.items() if c == i}  # one of each group
    assert set(rows[4]) == set(rows[3])  # nothing goes, secrets are masked
    changed = [i for i in rows[4] if rows[4][i] != rows[3][i]]
    assert all(secrets.MASK in rows[4][i] for i in changed)
    check_pieces(steps[-1].collect(), list(rows[4].items()), packing.CAPACITY)


def test_clashing_columns_pass(spark, tiny):
    """Columns named like what the operators make inside."""
    docs = base.table(spark, tiny, "documents").limit(60)
    names = ("score", "lang_pred", "row", "id", "h1", "h2", "of", "cut", "found", "zz_of", "kept", "class", "hash", "owner", "key")
    odd = docs.selectExpr("*", *(f"concat('{n}', doc_id) as {n}" for n in names)).cache()
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, odd, tiny)
        assert out.columns == odd.columns, name
        assert all(r[n] == f"{n}{r['doc_id']}" for r in out.collect() for n in names), name
    assert packing.pack(odd).select("doc_id").distinct().count() == 60


def test_copies_without_ids_and_repeated_rows(spark):
    long = " ".join(f"w{i}" for i in range(40))
    rows = [(1, long), (1, long), (2, long + " end"), (None, "alone without an id here"), (None, "alone without an id here"), (None, long), (7, None), (8, None), (8, None), (9, ""), (5, "one text of five words"), (5, "another text of five words")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(cp.drop_copies(spark, docs, "").collect(), key=str)
    want = [(1, long), (None, "alone without an id here"), (7, None), (8, None), (9, ""), (5, "one text of five words"), (5, "another text of five words")]
    got = [tuple(r) for r in got]
    assert (None, long) in got or (1, long) in got  # one of the group with and without an id
    assert sorted(map(str, set(got) - {(None, long), (1, long)})) == sorted(map(str, set(want) - {(1, long)})) and len(got) == len(set(got))


def test_empty_table_and_nulls(spark, tiny):
    docs = base.table(spark, tiny, "documents")
    odd = spark.createDataFrame([(10**6, None, None, None, None), (10**6 + 1, "", "en", None, 0)], docs.schema)
    for name, stage in cp.STAGES:
        assert stage(spark, docs.limit(0), tiny).count() == 0, name
    kept = {name: {r["doc_id"] for r in stage(spark, odd, tiny).collect()} for name, stage in cp.STAGES}
    assert kept["language"] == set()  # no letter, no language
    assert all(kept[n] == {10**6, 10**6 + 1} for n in ("neardup", "secrets", "packing"))
    assert len(kept["quality"]) in (0, 2)  # empty texts are judged alike
