"""Language identification by segmentation-marginalised unigrams over a fixed public vocabulary.

Method: each language has a probability for every piece of the vocabulary.  A word's probability in a language is the
sum over all its segmentations into pieces, by a forward pass; a text's is the product over its words.  The piece
probabilities are trained by expectation maximisation on the word counts of a bounded sample of labelled rows
(``TRAIN_DOCS`` rows by hash of the id, shared evenly by the languages): all words of the sample, whole, each round a
distributed pass over them whose sums per piece come together.  Everything else covers all rows.

The vocabulary is taken whole but for pieces that hold an upper-case letter, which no lower-cased text can use.

Edge cases: a text that is null or has no letter is ``und`` with score 0; letters the vocabulary lacks take a floor
probability; with no labelled row to learn from all is ``und``; a very long text or word is scored whole; repeated rows
each give their row; a row without an id is scored but not learned from; an empty table gives no rows; extra columns
are ignored.
"""

from __future__ import annotations

import re
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import base
from .lattice import Arcs, Pieces

TRAIN_DOCS, EM_ROUNDS = 12_000, 3
FLOOR, PSEUDO, TINY = 1e-8, 0.02, 1e-200
#: Words of a batch of the forward pass, and what a worker keeps of chunks and words it has seen.
BATCH, CHUNK_CACHE, WORD_CACHE = 20_000, 300_000, 400_000
_WORDS = re.compile(r"[^\W\d_]+")
_MARK = "▁"


def default_vocabulary() -> str:
    from reclink import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def pieces_of(path: str) -> list[str]:
    """The vocabulary's pieces without control and byte pieces and those that a lower-cased text cannot hold."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    own = (sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_byte(i) or sp.is_unknown(i)))
    return sorted({p for p in own if p == p.lower()})


class Lattice:
    """Lattices of words over a vocabulary."""

    def __init__(self, pieces: list[str]):
        self.tree = Pieces({p: i for i, p in enumerate(pieces)})

    def arcs(self, words: list[str]) -> tuple[Arcs, np.ndarray]:
        """The words' arcs, and the words in the order of their strings: the longest first."""
        lengths = np.array([len(w) for w in words], dtype=np.int64)
        order = np.argsort(-lengths, kind="stable")
        codes = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        return self.tree.arcs(self.tree.kind[codes], (np.cumsum(lengths) - lengths)[order], lengths[order]), order


def _forward(arcs: Arcs, width: int, prob: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log-probability of each string in each language, and each arc's share of its node's."""
    layer, first = arcs.layer, arcs.first
    many = np.diff(first)
    share = prob[arcs.piece]
    total = np.ones((layer[-1] + 1, prob.shape[1]))  # the last one is the beginning
    n = int(layer[1])
    scale, out = np.zeros((n, prob.shape[1])), np.zeros((n, prob.shape[1]))
    for e in range(len(layer) - 1):
        lo, hi = int(layer[e]), int(layer[e + 1])
        own = slice(first[lo], first[hi])
        share[own] *= total[arcs.source[own]]
        total[lo:hi] = np.add.reduceat(share[own], first[lo:hi] - first[lo], axis=0)
        share[own] /= np.repeat(total[lo:hi], many[lo:hi], axis=0)
        out[: hi - lo] = scale[: hi - lo] + np.log(total[lo:hi])
        small = np.flatnonzero((total[lo:hi] < TINY).any(axis=1))
        if len(small):  # keep what can still be reached in range
            by = total[lo + small]
            for s in range(max(0, e - width), e + 1):
                total[layer[s] + small] /= by
            scale[small] += np.log(by)
    return out, share


def forward(words: list[str], lattice: Lattice, prob: np.ndarray, counts: np.ndarray | None = None):
    """Log-probability of each word in each language (words x languages), all segmentations summed.

    ``prob``: pieces and a last row for characters without a piece, by language.  With ``counts`` (words x languages)
    also the expected number of times each piece is used: each node hands what reaches it on to its arcs by their shares,
    from the words' ends back.
    """
    out = np.zeros((len(words), prob.shape[1]))
    expected = np.zeros_like(prob) if counts is not None else None
    step = max(1, 4 * BATCH // prob.shape[1]) if prob.shape[1] else len(words) or 1
    for at in range(0, len(words), step):
        arcs, order = lattice.arcs(words[at : at + step])
        out[at + order], share = _forward(arcs, lattice.tree.width, prob)
        if counts is None:
            continue
        layer, first = arcs.layer, arcs.first
        many = np.diff(first)
        visits = np.zeros((layer[-1] + 1, prob.shape[1]))
        given, ends = counts[at + order], np.append(np.diff(layer), 0)
        for e in range(len(layer) - 2, -1, -1):
            lo, hi = int(layer[e]), int(layer[e + 1])
            visits[lo + int(ends[e + 1]) : hi] = given[int(ends[e + 1]) : hi - lo]  # words that end here
            own = slice(first[lo], first[hi])
            share[own] *= np.repeat(visits[lo:hi], many[lo:hi], axis=0)
            np.add.at(visits, arcs.source[own], share[own])
        piece = np.where(arcs.piece < 0, len(prob) - 1, arcs.piece)
        for c in range(prob.shape[1]):
            expected[:, c] += np.bincount(piece, share[:, c], minlength=len(prob))
    return out, expected


def words_of(text: str) -> list[str]:
    return [_MARK + w for w in _WORDS.findall(text.lower())]


def real_words(text: str) -> list[str]:
    """The words that hold a letter."""
    return [w for w in words_of(text) if w[1:].isalpha() or any(x.isalpha() for x in w)]


def apart(text: str) -> str:
    """Lower case, with common signs as blanks: the same words, fewer different chunks."""
    text = text.lower()
    for sign in ".,!?|*#$%&":
        if sign in text:
            text = text.replace(sign, " ")
    return text


class Model:
    """Languages, their priors and piece probabilities; small and of bounded size, so it is broadcast."""

    def __init__(self, langs: list[str], prior: np.ndarray, pieces: list[str], prob: np.ndarray):
        self.langs, self.prior, self.pieces, self.prob, self.uid = langs, prior, pieces, prob, uuid.uuid4().hex


class Scorer:
    """Scores texts; log-probabilities of words, and sums over the words of what white space separates, are kept."""

    def __init__(self, model: Model):
        self.model, self.lattice = model, Lattice(model.pieces)
        self.words: dict[str, int] = {}
        self.rows = np.zeros((WORD_CACHE, len(model.langs)))
        self.chunks: dict[str, int] = {}
        self.table = np.zeros((CHUNK_CACHE + 1, len(model.langs) + 1))

    def _learn(self, fresh: list[str]) -> None:
        parts = [real_words(c) for c in fresh]
        new = list({w for ws in parts for w in ws} - self.words.keys())
        if len(self.words) + len(new) > WORD_CACHE:
            self.words.clear()
            new = list({w for ws in parts for w in ws})
            if len(new) > len(self.rows):  # one text with so many different words
                self.rows = np.zeros((len(new), self.rows.shape[1]))
        if new:
            first = len(self.words)
            self.rows[first : first + len(new)], _ = forward(new, self.lattice, self.model.prob)
            self.words.update(zip(new, range(first, first + len(new))))
        first = len(self.chunks)
        counts = np.array([len(ws) for ws in parts], dtype=np.int64)
        found = np.fromiter((self.words[w] for ws in parts for w in ws), dtype=np.int64, count=int(counts.sum()))
        total = np.zeros((len(fresh), self.rows.shape[1]))
        np.add.at(total, np.repeat(np.arange(len(fresh)), counts), self.rows[found])
        self.table[first : first + len(fresh), :-1] = total
        self.table[first : first + len(fresh), -1] = counts
        self.chunks.update(zip(fresh, range(first, first + len(fresh))))

    def scores(self, texts: list[str]) -> tuple[list[str], list[float]]:
        langs, tops = [], []
        at = 0
        while at < len(texts):  # as many texts at once as the caches hold
            split, fresh, end = [], set(), at
            while end < len(texts) and len(fresh) < CHUNK_CACHE // 8:
                parts = apart(texts[end]).split()
                split.append(parts)
                fresh.update(parts)
                end += 1
            fresh -= self.chunks.keys()
            if len(self.chunks) + len(fresh) > CHUNK_CACHE:
                self.chunks.clear()
                fresh = {p for parts in split for p in parts}
                if len(fresh) > CHUNK_CACHE:  # one text with so many different words
                    self.table = np.zeros((len(fresh) + 1, self.table.shape[1]))
            self._learn(list(fresh))
            for parts in split:
                total = self.table[np.fromiter(map(self.chunks.__getitem__, parts), dtype=np.int64, count=len(parts))].sum(axis=0)
                if total[-1] == 0 or not self.model.langs:
                    langs.append("und")
                    tops.append(0.0)
                else:
                    s = total[:-1] + self.model.prior
                    best = int(np.argmax(s))
                    langs.append(self.model.langs[best])
                    tops.append(float(1 / np.exp(s - s[best]).sum()))
            at = end
        return langs, tops


def scorer(model: Model) -> Scorer:
    return base.held(("scorer", model.uid), lambda: Scorer(model))


def train(docs: DataFrame, vocabulary: str | None = None, max_docs: int = TRAIN_DOCS) -> Model:
    """Learn from text and lang of the rows outside the held-out fold (crc32 of the id modulo 5 is 0)."""
    base.ship(docs.sparkSession)
    labelled = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & base.is_train("doc_id", 5, 0)).select("doc_id", "lang", "text")
    sizes = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # a row per language
    langs = sorted(sizes)
    pieces = pieces_of(vocabulary or default_vocabulary())
    total = sum(sizes.values())
    if not langs:
        return Model([], np.zeros(0), pieces, np.zeros((len(pieces) + 1, 0)))
    # each language gives the same number of rows, or all it has
    share = max_docs / len(langs)
    part = F.create_map(*(x for lang in langs for x in (F.lit(lang), F.lit(min(1.0, share / sizes[lang])))))
    sample = labelled.where(base.hash_fraction("doc_id") < part[F.col("lang")])

    def count(batches):
        from collections import Counter

        base.release()
        for b in batches:
            got: dict[str, Counter] = {}
            for lang, text in zip(b.column(0).to_pylist(), b.column(1)):
                got.setdefault(lang, Counter()).update(words_of(text.as_py() or ""))
            flat = [(lang, w, n) for lang, c in got.items() for w, n in c.items() if any(x.isalpha() for x in w)]
            yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in flat], pa.string()), pa.array([f[1] for f in flat], pa.string()), pa.array([f[2] for f in flat], pa.int64())], names=["lang", "word", "n"])

    counts = sample.select("lang", "text").mapInArrow(count, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    words = base.materialize(counts.groupBy("word").agg(F.collect_list(F.struct("lang", "n")).alias("by")), "words")  # a list is as long as there are languages
    prob = np.full((len(pieces) + 1, len(langs)), 1.0 / len(pieces))
    prob[-1] = FLOOR
    for _ in range(EM_ROUNDS):
        prob[:-1] = _expected(words, langs, pieces, prob) + PSEUDO
        prob[:-1] /= prob[:-1].sum(axis=0)
    prior = np.log(np.array([(sizes[x] + 1) / (total + len(langs)) for x in langs]))
    return Model(langs, prior, pieces, prob)


def _expected(words: DataFrame, langs: list[str], pieces: list[str], prob: np.ndarray) -> np.ndarray:
    """How often each language's words use each piece, over all their segmentations.  The driver gets a row per piece."""
    spark = words.sparkSession
    sent = spark.sparkContext.broadcast((langs, pieces, prob))
    name = zlib.crc32("\n".join(pieces).encode())

    def run(batches):
        langs, pieces, prob = sent.value
        lattice = base.held(("lattice", name), lambda: Lattice(pieces))
        place = {x: i for i, x in enumerate(langs)}
        used = np.zeros_like(prob)
        for b in batches:
            for at in range(0, b.num_rows, BATCH):
                some = b.slice(at, BATCH)
                seen = np.zeros((some.num_rows, len(langs)))
                for row, by in enumerate(some.column(1).to_pylist()):
                    for x in by:
                        seen[row, place[x["lang"]]] = x["n"]
                used += forward(some.column(0).to_pylist(), lattice, prob, seen)[1]
        p, c = np.nonzero(used[:-1])
        yield pa.RecordBatch.from_arrays([pa.array(p.astype(np.int32)), pa.array(c.astype(np.int32)), pa.array(used[p, c])], names=["piece", "lang", "n"])

    each = words.select("word", "by").mapInArrow(run, "piece int, lang int, n double")
    # summed as whole numbers, so that the sums do not depend on the order of tasks
    got = each.groupBy("piece", "lang").agg(F.sum(F.round(F.col("n") * (1 << 20)).cast("long")).alias("n")).toArrow()
    out = np.zeros((len(pieces), len(langs)))
    out[got.column("piece").to_numpy(), got.column("lang").to_numpy()] = got.column("n").to_numpy() / float(1 << 20)
    return out


def predict(docs: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """``keep`` columns, lang_pred, score: the language of the whole text and its posterior probability."""
    spark = docs.sparkSession
    base.ship(spark)
    sent = spark.sparkContext.broadcast(model)
    names = keep or ["doc_id"]
    schema = docs.select(*names).schema.add("lang_pred", "string").add("score", "double")

    sent_text = [] if "text" in names else [F.col("text")]
    at = names.index("text") if "text" in names else len(names)

    def run(batches):
        s = scorer(sent.value)
        for b in batches:
            langs, tops = s.scores([t or "" for t in b.column(at).to_pylist()])
            yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(langs, pa.string()), pa.array(tops, pa.float64())], names=[*names, "lang_pred", "score"])

    return docs.select(*names, *sent_text).mapInArrow(run, schema)


def known(docs: DataFrame, model: Model, least: float) -> DataFrame:
    """The rows of ``docs`` whose text has letters and a language of probability ``least`` or more, with all their columns
    and no others."""
    spark = docs.sparkSession
    base.ship(spark)
    sent = spark.sparkContext.broadcast(model)
    place = docs.columns.index("text")

    def run(batches):
        s = scorer(sent.value)
        for b in batches:
            langs, tops = s.scores([t or "" for t in b.column(place).to_pylist()])
            yield b.filter(pa.array([x != "und" and top >= least for x, top in zip(langs, tops)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op2_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language of every document."""
    docs = base.table(spark, sf_dir, "documents")
    out = predict(docs, train(docs))
    return out.select("doc_id", F.coalesce(~base.is_train("doc_id", 5, 0), F.lit(False)).alias("held_out"), "lang_pred", "score")
