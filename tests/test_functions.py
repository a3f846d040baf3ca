from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from reclink.functions import bloom, decision, phonetic, similarity, standardize
from reclink.functions.bloom import BloomSpec
from reclink.operators.preprocess import preprocess


def one(spark, *cols):
    return spark.range(1).select(*cols).collect()[0]


def test_standardise(spark):
    rows = [("São  João, d'Água",), ("straße",), (None,), ("",), ("...",)]
    got = [r[0] for r in spark.createDataFrame(rows, "x string").select(standardize.text(F.col("x"))).collect()]
    assert got == ["SAO JOAO D AGUA", "STRASSE", None, "", ""]


def test_dates(spark):
    rows = [("20010203",), ("2001-02-03",), ("03/02/2001",), ("nonsense",), (None,)]
    got = [r[0] for r in spark.createDataFrame(rows, "x string").select(standardize.date(F.col("x"))).collect()]
    assert got == ["20010203"] * 3 + [None, None]


def test_dedupe_keeps_the_first_by_order(spark):
    df = spark.createDataFrame([("a", 2), ("a", 1), ("b", 3)], "k string, v int")
    assert sorted(map(tuple, standardize.dedupe(df, ["k"], [F.asc("v")]).collect())) == [("a", 1), ("b", 3)]
    assert standardize.dedupe(df, ["k"]).count() == 2


def test_abbreviated_names_meet(spark):
    full, short = F.lit("MARIA DOS SANTOS OLIVEIRA"), F.lit("MARIA S OLIVEIRA")
    r = one(spark, similarity.dice_text(full, short).alias("a"), similarity.dice_text(standardize.abbreviation(full), standardize.abbreviation(short)).alias("b"))
    assert r["b"] > r["a"] and r["b"] == 1.0


@pytest.mark.parametrize("k", [1, 2, 3, 4])
@pytest.mark.parametrize("scheme", ["double", "independent", "simple"])
def test_no_false_negatives(spark, k, scheme):
    r = one(spark, *(bloom.encode(F.lit(t), 50, k, scheme=scheme).alias(n) for n, t in (("w", "MARIA OLIVEIRA"), ("p", "RIA O"), ("q", ""))))
    assert r["w"] & r["p"] == r["p"] and r["q"] == 0 and r["w"] < 1 << 50


def test_table_and_open_alphabet_agree(spark):
    for t in ("MARIA OLIVEIRA", "A", "", "X1 2Y"):
        r = one(spark, bloom.encode(F.lit(t), 40, 3).alias("a"), bloom.encode_open(F.lit(t), 40, 3).alias("b"))
        assert r["a"] == r["b"]
    r = one(spark, bloom.encode(F.lit("ABC"), 40, 2, key="k").alias("a"), bloom.encode_open(F.lit("ABC"), 40, 2, key="k").alias("b"), bloom.encode(F.lit("ABC"), 40, 2).alias("c"))
    assert r["a"] == r["b"] != r["c"]


def test_bits_round_trip(spark):
    df = bloom.encode_record(spark.createDataFrame([(1, "ANA", "19800101", "X")], "id long, name string, birth string, city string"), keep=["id"])
    lines = bloom.to_bits(df, BloomSpec())
    assert len(lines.first()["bits"]) == 110
    back = bloom.from_bits(lines.select("id", "bits"), BloomSpec()).first()
    assert [back[w] for w in BloomSpec().words] == [df.first()[w] for w in BloomSpec().words]


def test_anonymise_drops_identity(spark):
    df = spark.createDataFrame([(1, "ANA", "19800101", "X", "secret")], "id long, name string, birth string, city string, tax string")
    got = bloom.anonymise(df, BloomSpec(), "id", F.col("city"), "key")
    assert set(got.columns) == {"id", "block", "w_name", "w_birth", "w_city", "has", "ones"}
    assert got.first()["block"] != bloom.anonymise(df, BloomSpec(), "id", F.col("city"), "other").first()["block"]
    with pytest.raises(ValueError):
        bloom.anonymise(df, BloomSpec(), "id", F.col("city"), "")


def test_preprocess_lets_no_clear_field_through(spark):
    rows = [(1, "São João", "03/02/2001", None, "x1"), (2, None, "nonsense", "Rio", "x2"), (3, "SAO  JOAO", "2001-02-03", " ", "x3")]
    df = spark.createDataFrame(rows, "pid long, nome string, nasc string, munic string, tax string")
    fields = standardize.FieldMap(name="nome", birth="nasc", city="munic")
    run = lambda **kw: preprocess(df, fields, BloomSpec(), "pid", "key", dates=("birth",), **kw)
    got = {r["id"]: r for r in run(defaults={"city": "NONE"}, tokens={"year": F.substring("birth", 1, 4)}).collect()}
    assert set(got[1].asDict()) == {"id", "block", "w_name", "w_birth", "w_city", "has", "ones", "year"}
    clear = {"SAO JOAO", "RIO", "20010203", "2001", "NONE"}
    assert all(str(v).upper() not in clear for r in got.values() for v in r.asDict().values() if v is not None)
    assert [got[i]["has"] for i in (1, 2, 3)] == [3, 4, 3] and got[1]["block"] is None and got[2]["block"]
    assert got[1]["w_name"] == got[3]["w_name"] and got[1]["w_birth"] == got[3]["w_birth"] and got[1]["year"] == got[3]["year"]
    assert got[1]["w_city"] and not {r["id"]: r for r in run().collect()}[1]["w_city"]  # a default has bits, nothing has none
    assert sorted(r["id"] for r in run(dedupe=["name", "birth", "city"]).collect()) == [1, 2]


def test_characters_beyond_the_alphabet_set_no_bits(spark):
    words = ("1980-01-01", "1980", "D'AVILA", "AVILA", "--", " é", "É", "a", "ab", "")
    r = one(spark, *(bloom.encode(F.lit(w), 50).alias(f"x{i}") for i, w in enumerate(words)))
    got = dict(zip(words, r))
    assert got["--"] == got[" é"] == got["É"] == got["a"] == got["ab"] == got[""] == 0
    assert got["1980-01-01"] & got["1980"] == got["1980"] and got["D'AVILA"] == got["AVILA"]


def test_open_schemes(spark):
    for scheme in ("simple", "independent", "double"):
        r = one(spark, bloom.encode(F.lit("MARIA 7"), 50, 2, scheme=scheme).alias("a"), bloom.encode_open(F.lit("MARIA 7"), 50, 2, scheme=scheme).alias("b"))
        assert r["a"] == r["b"], scheme
    for f in (bloom.encode, bloom.encode_open):
        with pytest.raises(ValueError):
            f(F.lit("A"), 50, scheme="other")


def test_metaphone_beginnings(spark):
    words = {"WRIGHT": "RT", "NIGHT": "NT", "KNIGHT": "NT", "AESOP": "ESP"}
    r = one(spark, *(phonetic.metaphone(F.lit(w)).alias(w) for w in words))
    assert r.asDict() == words


def test_width_bounds(spark):
    with pytest.raises(ValueError):
        bloom.encode(F.lit("A"), 63)
    assert bloom.suggest_width(20, 0.01)[0] > bloom.suggest_width(20, 0.1)[0]


def test_bands_are_exact(spark):
    rows = [(8999, 10000, 10000), (9000, 10000, 10000), (9600, 10000, 10000), (9601, 10000, 10000), (0, 0, 0), (10000, 10000, 10000)]
    got = [(r["c"], r["s"]) for r in spark.createDataFrame(rows, "h long, a long, b long").select(decision.classify(F.col("h"), F.col("a"), F.col("b")).alias("c"), similarity.dice10k(F.col("h"), F.col("a"), F.col("b")).alias("s")).collect()]
    assert got == [("non-match", 8999), ("undecided", 9000), ("undecided", 9600), ("match", 9601), ("non-match", 0), ("match", 10000)]


def test_single_cut(spark):
    assert one(spark, decision.classify(F.lit(9), F.lit(10), F.lit(10), hi=None).alias("c"))["c"] == "match"


def test_phonetic_keys_merge_spellings(spark):
    for f, a, b in ((phonetic.soundex, "ROBERT", "RUPERT"), (phonetic.metaphone, "PHILIP", "FILIP"), (phonetic.phonetic_pt, "WALTER", "VALTER")):
        r = one(spark, f(F.lit(a)).alias("a"), f(F.lit(b)).alias("b"))
        assert r["a"] == r["b"] != ""
