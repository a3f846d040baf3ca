"""Best-fit packing: tokenised documents into as few fixed-length sequences as possible.

Method: the histogram of piece lengths (at most ``capacity`` counts, whatever the corpus) defines a configuration
linear program: patterns of lengths that fill a sequence, each used a fractional number of times, covering every
piece.  It is solved by multiplicative weights, where the cheapest violated pattern is priced by a knapsack dynamic
program over lengths, and the fractional solution is rounded down; what that leaves uncovered is packed by best fit
on the histogram.  The driver only ever sees the histogram.  Pieces are then placed by their rank within their
length, which needs no piece to know any other: rank -> pattern -> instance -> offset is arithmetic on a table of
patterns of bounded size.

Above ``N_GROUPS`` different lengths the program prices groups of adjacent lengths, rounded up to their largest; the
patterns it gives are then filled with true lengths, the last one with the longest that fits, which takes up what the
rounding left.  Grouping can cost sequences, never rows.

Edge cases: null text counts as empty; an empty document is the single terminating id; a very long text is tokenised
whole and cut into pieces; repeated rows are separate documents; a row without an id is one too, its pieces carry the
null; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from array import array
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import base

CAPACITY = 2048
RANK_BUCKETS = 4096
N_GROUPS = 160
CHUNK_CACHE, WORD_CACHE = 250_000, 500_000

# ------------------------------------------------------------------------------------------------ tokenising

#: Characters for which lower-casing, composition and character classes are the same here and in the tokenizer.
_PLAIN = re.compile("[^\x00-\x1b\x20-\x84\x86-\xff]")
_PRETOKEN = re.compile("[a-zªµºß-öø-ÿ]+|'(?:s|t|re|ve|m|ll|d)|[0-9²³¹¼-¾]|[^\\s0-9²³¹¼-¾a-zªµºß-öø-ÿ]+")


def _byte_alphabet() -> list[str]:
    """Byte-level BPE's printable stand-in of each byte."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {b: chr(b) for b in shown}
    for b in range(256):
        table.setdefault(b, chr(256 + len(table) - len(shown)))
    return [table[b] for b in range(256)]


class FastEncoder:
    """The tokenizer's ids as little-endian unsigned 32-bit bytes; words' ids are kept in bounded caches.

    White space always separates pieces in this vocabulary, so a chunk's ids do not depend on its neighbours.  A text
    outside the plain character range, or with a special token's mark, goes to the tokenizer whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.model = self.whole.model
        self.alphabet = _byte_alphabet()
        self.words = base.BoundedCache(self._word, WORD_CACHE)
        self.chunks = base.BoundedCache(self._chunk, CHUNK_CACHE)

    def _word(self, word: str) -> bytes:
        alphabet = self.alphabet
        return array("I", [t.id for t in self.model.tokenize("".join([alphabet[b] for b in word.encode()]))]).tobytes()

    def _chunk(self, chunk: str) -> bytes:
        return b"".join([self.words[w] for w in _PRETOKEN.findall(chunk.lower())])

    def encode(self, text: str) -> bytes:
        if "<|" in text or not text.isascii() and _PLAIN.search(text):
            return array("I", self.whole.encode(text, add_special_tokens=False).ids).tobytes()
        return b"".join(map(self.chunks.__getitem__, text.split()))


def encoder(path: str) -> FastEncoder:
    return base.held(("encoder", path), lambda: FastEncoder(path))


def default_tokenizer() -> str:
    from reclink import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: each document's ids and a final 0, cut where longer than ``capacity``."""
    base.ship(docs.sparkSession)

    def run(batches):
        enc, step = encoder(tokenizer_path).encode, 4 * capacity
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            for doc, text in zip(b.column(0).to_pylist(), b.column(1)):
                ids = enc(text.as_py() or "") + b"\0\0\0\0"
                for k, at in enumerate(range(0, len(ids), step)):
                    part = ids[at : at + step]
                    for to, v in zip(out, (doc, k, at // 4, len(part) // 4, zlib.crc32(part))):
                        to.append(v)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, kinds)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(run, _PIECES)


# ------------------------------------------------------------------------------------------------ the linear program


def _price(weights: np.ndarray, lengths: np.ndarray, limit: np.ndarray, capacity: int) -> dict[int, int]:
    """Knapsack by dynamic programming: the pattern of the greatest weight within ``capacity``, as {length: times}.

    Each length may be taken as often as it fits and as ``limit`` says; multiples are split into powers of two, so
    that one vectorised pass per power suffices.
    """
    best = np.zeros(capacity + 1)
    taken: list[tuple[int, int, np.ndarray]] = []
    for size, w, most in zip(lengths.tolist(), weights.tolist(), limit.tolist()):
        left, k = min(most, capacity // size), 1
        while left > 0:
            n = min(k, left)
            room = n * size
            gain = best[: capacity + 1 - room] + n * w
            better = gain > best[room:] + 1e-15
            if better.any():
                best[room:] = np.where(better, gain, best[room:])
                taken.append((size, n, better))
            left -= n
            k *= 2
    room, pattern = int(np.argmax(best)), {}
    for size, n, better in reversed(taken):
        at = room - n * size
        if at >= 0 and better[at]:
            pattern[size] = pattern.get(size, 0) + n
            room = at
    return pattern


def _groups(hist: dict[int, int], capacity: int, n_groups: int) -> list[tuple[int, int]]:
    """Adjacent lengths merged and rounded up to the largest of a group, so that pricing stays cheap: (length, count)."""
    sizes = sorted(hist)
    if len(sizes) <= n_groups:
        return [(s, hist[s]) for s in sizes]
    per, out, count, total = sum(s * hist[s] for s in sizes) / n_groups, [], 0, 0.0
    for s in sizes:
        count, total = count + hist[s], total + s * hist[s]
        if total >= per:
            out.append((s, count))
            count, total = 0, 0.0
    if count:
        out.append((sizes[-1], count))
    return out


def configuration_lp(hist: dict[int, int], capacity: int = CAPACITY, rounds: int = 200, n_groups: int = N_GROUPS, rate: float = 0.2) -> list[tuple[dict[int, int], float]]:
    """Patterns and the fractional number of times each is used, covering every length of ``hist`` (lengths in groups).

    Multiplicative weights: a length's price starts at its size and moves by a factor after each round, down where the
    round's pattern held more of it than its share of a mean sequence, up where it held less; each round adds the
    pattern of the greatest total price.  The mean of the rounds, scaled to the corpus, is the solution.
    """
    groups = _groups(hist, capacity, n_groups)
    if not groups:
        return []
    sizes = np.array([s for s, _ in groups])
    need = np.array([c for _, c in groups], dtype=float)
    volume = max(1.0, float((sizes * need).sum()) / capacity)
    share = need / volume
    most = np.minimum(need, capacity // sizes).astype(int)
    width = np.maximum(most, share)
    exponent, used = np.zeros(len(groups)), {}
    where = {int(s): i for i, s in enumerate(sizes)}
    for _ in range(rounds):
        pattern = _price(sizes * np.exp(exponent), sizes, most, capacity)
        key = tuple(sorted(pattern.items()))
        used[key] = used.get(key, 0) + 1
        got = np.zeros(len(groups))
        for s, n in pattern.items():
            got[where[s]] = n
        exponent += rate * (share - got) / width
    return [(dict(k), n * volume / rounds) for k, n in used.items()]


class _Stock:
    """What is left of each length, with the longest that fits some room found by bisection."""

    def __init__(self, hist: dict[int, int]):
        self.left = dict(hist)
        self.sizes = sorted(hist)

    def longest(self, room: int, taken: dict[int, int]) -> int | None:
        i = bisect_right(self.sizes, room) - 1
        while i >= 0 and self.left[self.sizes[i]] <= taken.get(self.sizes[i], 0):
            i -= 1
        return self.sizes[i] if i >= 0 else None

    def take(self, pattern: dict[int, int], times: int) -> None:
        for s, n in pattern.items():
            self.left[s] -= n * times
            if not self.left[s]:
                del self.left[s]
                self.sizes.pop(bisect_right(self.sizes, s) - 1)


def _fill(stock: _Stock, wanted: dict[int, int], floors: dict[int, int], capacity: int) -> dict[int, int]:
    """A pattern of true lengths: for each wanted group the longest of its lengths left, for the last one the longest
    that fits (it takes up the room that groups' rounding left), then best fit.  Empty where a group has run out."""
    real: dict[int, int] = {}
    room = capacity
    order = [s for s, n in sorted(wanted.items(), reverse=True) for _ in range(n)]
    for k, s in enumerate(order, 1):
        t = stock.longest(room if k == len(order) else min(s, room), real)
        if t is None or t <= floors[s]:
            return {}
        real[t] = real.get(t, 0) + 1
        room -= t
    while (t := stock.longest(room, real)) is not None:
        real[t] = real.get(t, 0) + 1
        room -= t
    return real


def solve(hist: dict[int, int], capacity: int = CAPACITY) -> list[tuple[dict[int, int], int]]:
    """Patterns of true lengths and whole multiplicities that hold exactly the pieces of ``hist``.

    The linear program's patterns are used as often as their fractional use rounded down says, as long as their
    lengths last; what this leaves fills further sequences by best fit, the longest first.
    """
    hist = {int(s): int(c) for s, c in hist.items() if c > 0}
    full = hist.pop(capacity, 0)
    program = sorted(configuration_lp(hist, capacity), key=lambda x: -x[1])
    bounds = sorted({s for wanted, _ in program for s in wanted} | {s for s, _ in _groups(hist, capacity, N_GROUPS)})
    floors = dict(zip(bounds, [0, *bounds]))
    stock, out = _Stock(hist), {}
    for wanted, times in [*program, ({}, float("inf"))]:
        while times >= 1 and stock.left and (real := _fill(stock, wanted, floors, capacity)):
            n = int(min([times, *(stock.left[t] // k for t, k in real.items())]))
            key = tuple(sorted(real.items(), reverse=True))
            out[key] = out.get(key, 0) + n
            stock.take(real, n)
            times -= n
    patterns = [(dict(k), n) for k, n in out.items()]
    return [({capacity: 1}, full), *patterns] if full else patterns


# ------------------------------------------------------------------------------------------------ placing


def _slots(patterns: list[tuple[dict[int, int], int]]) -> np.ndarray:
    """Rows (length, first rank, per instance, first sequence, offset in it), sorted by length and rank: which ranks of
    a length stand in which pattern's instances.  As many rows as patterns have lengths, whatever the corpus."""
    seen: dict[int, int] = {}
    rows, first = [], 0
    for pattern, times in patterns:
        at = 0
        for size, n in pattern.items():
            rows.append((size, seen.get(size, 0), n, first, at))
            seen[size] = seen.get(size, 0) + n * times
            at += n * size
        first += times
    return np.array(sorted(rows), dtype=np.int64).reshape(-1, 5)


_PLACED = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"


def pack(docs: DataFrame, tokenizer_path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """Each piece with its sequence and offset: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    spark = docs.sparkSession
    cut = base.materialize(pieces(docs, tokenizer_path or default_tokenizer(), capacity), "pieces")
    bucket = F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(RANK_BUCKETS)).cast("int")
    cells = base.materialize(cut.groupBy("length", bucket.alias("bucket")).agg(F.count("*").alias("n")), "cells")
    hist = {r["length"]: r["n"] for r in cells.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most ``capacity`` rows
    slots = spark.sparkContext.broadcast(_slots(solve(hist, capacity)))
    ahead = cells.select("length", "bucket", (F.sum("n").over(W.partitionBy("length").orderBy("bucket")) - F.col("n")).alias("ahead"))
    local = F.row_number().over(W.partitionBy("length", "bucket").orderBy("doc_id", "piece", "start", "ids_crc32")) - 1
    ranked = cut.withColumn("bucket", bucket).withColumn("local", local).join(ahead, ["length", "bucket"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("ahead") + F.col("local")).alias("rank"))

    def place(batches):
        size, lo, per, first, at = slots.value.T
        keys = size * (1 << 48) + lo
        for b in batches:
            length, rank = (b.column(k).to_numpy(zero_copy_only=False) for k in (3, 5))
            i = np.searchsorted(keys, length * (1 << 48) + rank, side="right") - 1
            within = rank - lo[i]
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(first[i] + within // per[i]), pa.array(at[i] + within % per[i] * length)], names=[f.split()[0] for f in _PLACED.split(", ")])

    return ranked.mapInArrow(place, _PLACED)


def op7_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, packed into sequences of at most 2,048 tokens."""
    return pack(base.table(spark, sf_dir, "documents"))
