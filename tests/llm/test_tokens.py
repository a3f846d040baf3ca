from __future__ import annotations

import zlib
from array import array
from collections import Counter

import numpy as np
import pytest

from reclink.llm import base, langid, packing, quality, sampling, tokencount

TEXTS = [None, "", " ", "\n\n", "a", "the cat  sat\ton the mat.", "  leading", "trailing   ", "▁ mark ▁▁ x", "éàüß ñ 漢字 🙂🙂 é", "x" * 700, "nul\0byte", "It's we'll I'D O'REILLY 'tis", "½ ² 3rd 1,234.5", "\x1c\x1d\x85\xa0odd space", "<|endoftext|> text <|x", "ǅ İstanbul ΣΑΣ ﬁ", "a" * 40 + " " + "word " * 4000]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t) for i, t in enumerate(TEXTS)] + [(4, "a")]
    return spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "'x' as ids", "1 as length", "2 as n", "'q' as bucket", "0.5 as score")


def whole_ids(text):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(packing.default_tokenizer())
    return array("I", t.encode(text or "", add_special_tokens=False).ids + [0])


def check_pieces(rows, texts, capacity=packing.CAPACITY):
    by = {}
    for r in rows:
        by.setdefault(r["doc_id"], []).append(r)
    for i, t in texts:
        ids = whole_ids(t)
        want = [(k // capacity, k, min(capacity, len(ids) - k), zlib.crc32(ids[k : k + capacity].tobytes())) for k in range(0, len(ids), capacity)]
        assert sorted({(r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in by[i]}) == want, (i, t)
    seqs = {}
    for r in rows:
        seqs.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in seqs.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(seqs)


def test_packing_whole_table(spark, small):
    texts = [(r[0], r[1]) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()]
    rows = packing.op7_pack(spark, small).collect()
    used = check_pieces(rows, texts)
    assert used <= 1.02 * -(-sum(r["length"] for r in rows) // packing.CAPACITY)


def test_packing_edges(spark, docs):
    rows = packing.pack(docs).collect()
    check_pieces(rows, list(enumerate(TEXTS)))
    assert sum(r["doc_id"] == 4 for r in rows) == 2
    assert packing.pack(docs.limit(0)).count() == 0


def test_linear_program_beats_its_bound():
    rng = np.random.default_rng(2)
    for hist in ({1025: 50}, {700: 30, 648: 30}, {3: 1}, {2048: 5}, dict(Counter(rng.integers(1, 2048, 5000).tolist())), {1000: 10**9, 48: 3, 1024: 10**9}):
        got = packing.solve(hist)
        held = Counter()
        for p, n in got:
            assert sum(s * k for s, k in p.items()) <= 2048
            for s, k in p.items():
                held[s] += k * n
        assert held == Counter(hist)
        bound = max(-(-sum(s * c for s, c in hist.items()) // 2048), sum(c for s, c in hist.items() if s > 1024))
        assert sum(n for _, n in got) <= 1.05 * bound + 1


def greedy(word, starts, inners):
    n = at = 0
    while at < len(word):
        own = starts if at == 0 else inners
        k = next((k for k in range(len(word) - at, 0, -1) if word[at : at + k] in own), 0)
        if not k:
            return 1
        n, at = n + 1, at + k
    return n


def test_automaton_equals_greedy(spark, tiny):
    starts, inners = tokencount.pieces_of(langid.default_vocabulary())
    a, s, i = tokencount.Automaton(starts, inners), set(starts), set(inners)
    words = {w for r in spark.read.parquet(f"{tiny}/documents.parquet").select("text").collect() for w in r[0].split()} | {w for t in TEXTS if t for w in t.split()}
    assert all(a.count(w) == greedy(w, s, i) for w in words)
    b = tokencount.Automaton(["ab", "abcdx", "b"], ["b", "c", "cdy", "dz", "d"])
    for w in ("abcdz", "abcdx", "abcdy", "abc", "abcb", "q", "ba", "bcdy"):
        assert b.count(w) == greedy(w, {"ab", "abcdx", "b"}, {"b", "c", "cdy", "dz", "d"}), w


def test_token_counts(spark, docs):
    starts, inners = map(set, tokencount.pieces_of(langid.default_vocabulary()))
    got = {r["doc_id"]: r["n_tokens"] for r in tokencount.count(docs).collect()}
    assert got == {i: sum(greedy(w, starts, inners) for w in (t or "").split()) for i, t in enumerate(TEXTS)}


def test_sampled_pieces_are_lossless_and_reproducible(spark, docs, tiny):
    rows = sampling.encode(docs)
    back = {r["doc_id"]: r["text"] for r in sampling.decode(rows).collect()}
    assert back == dict(enumerate(TEXTS))
    again = {r["doc_id"]: r["ids"] for r in sampling.encode(docs.repartition(3)).collect()}
    assert {r["doc_id"]: r["ids"] for r in rows.collect()} == again
    out = sampling.op3_sampled_pieces(spark, tiny)
    assert out.where("not lossless").count() == 0


def test_samples_follow_the_lattice():
    s = sampling.Sampler(langid.default_vocabulary())
    word = "there"
    got = Counter(tuple(x.tolist()) for x in s.encode(list(range(6000)), [word] * 6000))

    def all_of(at):
        if at == len(word):
            yield (), 1.0
        for k in range(1, len(word) - at + 1):
            p = s.next.get(word[at : at + k], -1)
            if p >= 0:
                for rest, w in all_of(at + k):
                    yield (p, *rest), w * s.weight[p]

    exact = dict(all_of(0))
    total = sum(exact.values())
    assert set(got) <= set(exact)
    for seg, w in exact.items():
        assert abs(got[seg] / 6000 - w / total) < 0.03


def test_forward_sums_all_segmentations():
    pieces = ["▁", "▁a", "a", "b", "ab", "ba", "▁ab"]
    lattice = langid.Lattice(pieces)
    prob = np.vstack([np.random.default_rng(1).dirichlet(np.ones(len(pieces)), 2).T, np.full((1, 2), 1e-6)])

    def total(w):
        if not w:
            return np.ones(2)
        out = np.zeros(2)
        for k in range(1, len(w) + 1):
            if w[:k] in pieces:
                out = out + prob[pieces.index(w[:k])] * total(w[k:])
            elif k == 1:
                out = out + prob[-1] * total(w[1:])
        return out

    words = ["▁ab", "▁abab", "▁qa", "▁" + "ab" * 40]
    got, _ = langid.forward(words, lattice, prob)
    for w, row in zip(words[:3], got):
        assert np.allclose(row, np.log(total(w)))
    long = "▁" + "ab" * 12
    assert np.allclose(langid.forward([long], lattice, prob)[0][0], np.log(total(long)))


def test_language_held_out(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    got = langid.op2_langid(spark, small).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 0.97 * len(got)
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0 and 0 <= r["score"] <= 1 for r in got)


def test_language_scores_equal_brute_force(spark, tiny):
    """Each word's probability summed over its segmentations one place at a time, for every text of the table."""
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    model = langid.train(docs)
    prob = {p: row for p, row in zip(model.pieces, model.prob)}
    known: dict = {}

    def word(w):
        if w not in known:
            ways = [np.ones(len(model.langs))]
            for e in range(1, len(w) + 1):
                parts = [ways[e - k] * prob[w[e - k : e]] for k in range(1, min(16, e) + 1) if w[e - k : e] in prob]
                if w[e - 1] not in prob:
                    parts.append(ways[e - 1] * model.prob[-1])
                ways.append(sum(parts))
            known[w] = np.log(ways[-1])
        return known[w]

    want = {}
    for r in docs.select("doc_id", "text").collect():
        ws = langid.real_words(r["text"])
        s = sum((word(w) for w in ws), model.prior)
        want[r["doc_id"]] = (model.langs[int(np.argmax(s))], float(1 / np.exp(s - s.max()).sum())) if ws else ("und", 0.0)
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.predict(docs, model).collect()}
    assert got.keys() == want.keys()
    assert all(got[i][0] == want[i][0] and abs(got[i][1] - want[i][1]) < 1e-9 for i in want)


def test_expected_uses_add_up():
    """Each word's expected uses spell the word: pieces' lengths, weighted, add up to its length."""
    pieces = langid.pieces_of(langid.default_vocabulary())
    prob = np.random.default_rng(3).dirichlet(np.ones(len(pieces)), 2).T
    prob = np.vstack([prob, np.full((1, 2), 1e-8)])
    words = ["▁therefore", "▁straße", "▁漢字", "▁" + "ab" * 300]
    counts = np.array([[3.0, 1.0], [0.0, 2.0], [1.0, 1.0], [2.0, 0.0]])
    _, used = langid.forward(words, langid.Lattice(pieces), prob, counts)
    lengths = np.array([*map(len, pieces), 1.0])
    assert np.allclose(lengths @ used, np.array([len(w) for w in words]) @ counts)


def test_language_edges(spark, docs, small):
    model = langid.train(spark.read.parquet(f"{small}/documents.parquet"))
    got = {r["doc_id"]: r["lang_pred"] for r in langid.predict(docs, model).collect()}
    for i, t in enumerate(TEXTS):
        assert (got[i] == "und") == (not any(c.isalpha() for c in t or "")), (i, t)
    none = docs.selectExpr("doc_id", "text", "cast(null as string) as lang")
    assert {r["lang_pred"] for r in langid.predict(none, langid.train(none)).collect()} == {"und"}
    assert langid.predict(none.limit(0), langid.train(none.limit(0))).count() == 0


def test_quality_held_out(spark, small):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    got = quality.op8_quality(spark, small)
    rows = got.join(labels, "doc_id").where("held_out").collect()
    assert sum(r["predicted"] == r["quality"] for r in rows) >= 0.93 * len(rows)
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2 for r in rows)


def test_quality_scores_equal_brute_force(spark, tiny):
    """Features hashed a byte at a time with plain numbers, scored as a sum over a dict."""
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    weights = quality.train(docs, spark.read.parquet(f"{tiny}/labels.parquet"))
    mask, golden = (1 << 64) - 1, 0x9E3779B97F4A7C15
    of_byte = [int(x) for x in quality._BYTE]

    def mix(x):
        x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & mask
        x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & mask
        return x ^ (x >> 31)

    def score(text):
        runs = []
        for c in text.encode():
            kind = 1 if 97 <= c < 123 or c >= 128 else 2 if 65 <= c < 91 else 3 if 48 <= c < 58 else 0 if c in (9, 10, 11, 12, 13, 32) else 4
            sort = (0, 1, 1, 2, 3)[kind]
            if not runs or runs[-1][0] != sort:
                runs.append((sort, []))
            runs[-1][1].append((c, kind))
        words, shapes = [], []
        for sort, chars in runs:
            if sort:
                words.append(mix(sum(of_byte[c] * pow(golden | 1, k, 1 << 64) for k, (c, _) in enumerate(chars)) & mask))
                upper, n = sum(k == 2 for _, k in chars), len(chars)
                case = 0 if not upper else 1 + (n > 1) if upper == n else 3 if upper == 1 and chars[0][1] == 2 else 4
                level = (0, 1, 2, 3, 4, 4, 5, 5, 6, 6, 6, 6, 7)[min(n, 12)]
                shapes.append(mix((sort * 8 + case) * 16 + level + (1 << 40)))
        pair = lambda a, b: mix((a * golden + b) & mask)
        grams = [*words, *map(pair, words, words[1:]), *shapes, *map(pair, shapes, shapes[1:]), *(mix((((a * golden + b) & mask) * golden + c) & mask) for a, b, c in zip(shapes, shapes[1:], shapes[2:]))]
        count = Counter(g >> (64 - quality.BITS) for g in grams)
        norm = sum(count.values()) ** 0.5
        z = float(weights[0]) + sum(float(weights[i]) * 4 * n**0.5 / norm for i, n in count.items() if i)
        return 1 / (1 + np.exp(-min(30, max(-30, z))))

    rows = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
    got = {r["doc_id"]: r["score"] for r in quality.score(docs, weights).collect()}
    assert got.keys() == rows.keys() and all(abs(got[i] - score(t or "")) < 1e-5 for i, t in rows.items())


def test_quality_edges(spark, docs):
    labels = spark.createDataFrame([(3, 1, 0), (5, None, 0), (None, 1, 0), (5, 0, 1)], "doc_id long, quality int, toxic int")
    weights = quality.train(docs, labels)
    assert quality.score(docs, weights).count() == len(TEXTS) + 1
    empty = quality.train(docs, labels.limit(0))
    assert {r["score"] for r in quality.score(docs, empty).collect()} == {0.5}
    assert quality.score(docs.limit(0), empty).count() == 0


def test_bounded_cache():
    c = base.BoundedCache(len, 3)
    assert [c[x] for x in ("a", "bb", "ccc", "dddd")] == [1, 2, 3, 4] and len(c) <= 3


def test_small_language_caches_change_nothing(monkeypatch):
    pieces = langid.pieces_of(langid.default_vocabulary())
    prob = np.random.default_rng(4).dirichlet(np.ones(len(pieces) + 1), 2).T
    texts = [" ".join(f"{a}{b}. {b}{a}!" for a in ("the", "le", "der", x) for b in ("an", "un", x, "½")) for x in ("que", "und", "of", "y", "nous", "wir")] * 3 + ["", "123 !!"]
    model = langid.Model(["a", "b"], np.zeros(2), pieces, prob)
    want = langid.Scorer(model).scores(texts)
    monkeypatch.setattr(langid, "CHUNK_CACHE", 16)
    monkeypatch.setattr(langid, "WORD_CACHE", 10)
    got = langid.Scorer(model).scores(texts)
    assert got[0] == want[0] and np.allclose(got[1], want[1])
    assert want[0][-2:] == ["und", "und"]
