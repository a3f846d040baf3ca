"""SentencePiece encoding by forward filtering and backward sampling; lossless decoding.

Method: a text is cut wherever no piece of the vocabulary spans the cut (no piece holds the two characters next to each
other), so that the chunks' lattices together are the whole text's lattice.  Equal chunks of a batch of texts share one
lattice.  The forward pass filters, place by place and for all chunks at once, the total weight of all segmentations up
to each place; pieces are then drawn backwards, each with its exact share.  The draws come from a hash of the row's key,
the chunk's number and the step, and shares are compared as whole numbers, so that a row's segmentation depends on its
key and text alone, wherever and with whatever other rows it runs.  Characters the vocabulary lacks, and the mark that
stands for a blank, become their UTF-8 byte pieces, so that decoding gives the text back exactly.

A piece's weight falls with its rank in the vocabulary (``(rank + 8) ** -temperature``): the vocabulary is public and
fixed, nothing is trained.

Edge cases: null text gives null ids and decodes to null; empty text gives no ids; a very long text is a batch of its
own, worked on whole; repeated rows with one key give the same ids; a null key counts as the text ``None``; an empty
table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType

from . import base
from .langid import default_vocabulary
from .lattice import Arcs, Pieces
from .neardup import mix

TEMPERATURE, SEED = 1.0, 17
#: Characters worked on at once; longer texts are worked on alone.
GROUP_CHARS = 2_000_000
#: Places from which on few chunks are left to work on together.
LONG = 256
#: Weight from which on a chunk's weights are brought back into range; sixteen byte pieces stay above it.
TINY = 1e-200
#: Weight of a byte piece, which stands in where a character has no piece of its own.
BYTE_WEIGHT = 1e-9
_SHARE_BITS = np.int64(36)
_MARK = "▁"
_U = np.uint64


class Sampler:
    """The vocabulary as arrays, and lattices of all chunks of a batch of texts at once."""

    def __init__(self, path: str, temperature: float = TEMPERATURE):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.next: dict[str, int] = {}  # piece -> id
        self.byte = np.zeros(256, dtype=np.int32)
        self.weight = np.zeros(sp.get_piece_size() + 1)
        self.bytes_of: list[bytes] = [b""] * sp.get_piece_size()
        rank = 0
        for i in range(sp.get_piece_size()):
            p = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.byte[int(p[3:5], 16)] = i
                self.bytes_of[i] = bytes([int(p[3:5], 16)])
                self.weight[i] = BYTE_WEIGHT
            elif not (sp.is_control(i) or sp.is_unknown(i)):
                rank += 1
                self.weight[i] = (rank + 8.0) ** -temperature
                self.next[p] = i
                self.bytes_of[i] = p.replace(_MARK, " ").encode()
        self.weight[-1] = BYTE_WEIGHT  # piece -1: the byte pieces of one character
        spelled = dict(self.next)
        for c in range(128):
            spelled.setdefault(chr(c), int(self.byte[c]))
        self._index(spelled)

    def _index(self, pieces: dict[str, int]) -> None:
        """The tree of pieces, and pairs of character classes that stand in a piece."""
        self.tree = Pieces(pieces)
        kinds = self.tree.kinds
        self.inside = np.zeros(kinds * kinds, dtype=bool)
        self.inside[[a * kinds + b for a, b in self.tree.inside]] = True
        self.kind = self.tree.kind.copy()
        self.kind[ord(" ")], self.kind[ord(_MARK)] = self.kind[ord(_MARK)], 0  # the mark itself is left to byte pieces
        rng = np.random.Generator(np.random.PCG64(20240307))
        self.name = rng.integers(1, 1 << 63, kinds, dtype=np.uint64) * _U(2) + _U(1)

    def _chunks(self, texts: list[str]):
        """Codes and classes of all texts' characters; start and length of each chunk, and chunks per text."""
        codes = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        kind = self.kind[codes].astype(np.int64)
        cut = np.empty(len(codes), dtype=bool)
        cut[1:] = ~self.inside[kind[:-1] * self.tree.kinds + kind[1:]]
        ends = np.cumsum([len(t) for t in texts])
        cut[np.concatenate([[0], ends[:-1]])[np.diff(ends, prepend=0) > 0]] = True
        starts = np.flatnonzero(cut)
        return codes, kind, starts, np.diff(np.append(starts, len(codes))), np.diff(np.searchsorted(starts, ends), prepend=0)

    def _distinct(self, kind: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Chunks of different spelling, longest first, by where one stands; all chunks with equal ones together; and
        the number of each in that order."""
        place = np.arange(len(kind)) - np.repeat(starts, lengths)
        low = np.minimum(place, 1 << 20).astype(np.uint64)
        named = mix(np.add.reduceat(mix(self.name[kind] + low * _U(0x9E3779B97F4A7C15)), starts) + lengths.astype(np.uint64))
        together = np.argsort(named)
        new = np.diff(named[together], prepend=~named[together[:1]]) != 0
        at = together[new]
        order = np.argsort(-lengths[at], kind="stable")
        rank = np.empty(len(at), dtype=np.int64)
        rank[order] = np.arange(len(at))
        return at[order], together, rank[np.cumsum(new) - 1]

    def _lattice(self, kind: np.ndarray, starts: np.ndarray, lengths: np.ndarray):
        """The chunks' arcs, and the key of each: its node and the cumulative share of its node's weight up to it."""
        arcs = self.tree.arcs(kind, starts, lengths)
        share = self._forward(arcs)
        key = np.minimum((share * float(1 << _SHARE_BITS)).astype(np.int64), (1 << _SHARE_BITS) - 1)
        key[arcs.first[1:] - 1] = 1 << _SHARE_BITS
        return arcs, (np.repeat(np.arange(arcs.layer[-1]), np.diff(arcs.first)) << _SHARE_BITS) + key

    def _forward(self, arcs: Arcs) -> np.ndarray:
        """For each arc, the share that it and the arcs before it have of the weight of all ways to its node."""
        layer, first = arcs.layer, arcs.first
        many = np.diff(first)
        weight = self.weight[arcs.piece]
        total = np.ones(layer[-1] + 1)  # the last one is the beginning
        for e in range(len(layer) - 1):
            lo, hi = layer[e], layer[e + 1]
            if e >= LONG and hi - lo <= 4:
                self._forward_one_by_one(e, arcs, weight, total)
                break
            own = slice(first[lo], first[hi])
            weight[own] *= total[arcs.source[own]]
            total[lo:hi] = np.add.reduceat(weight[own], first[lo:hi] - first[lo])
            weight[own] /= np.repeat(total[lo:hi], many[lo:hi])
            small = np.flatnonzero(total[lo:hi] < TINY)
            if len(small):  # keep what can still be reached in range
                for s in range(max(0, e - self.tree.width), e):
                    total[layer[s] + small] /= total[lo + small]
                total[lo + small] = 1.0
        for j in range(1, int(many.max())):
            more = first[:-1][many > j] + j
            weight[more] += weight[more - 1]
        return weight

    def _forward_one_by_one(self, e: int, arcs: Arcs, weight: np.ndarray, total: np.ndarray) -> None:
        """What ``_forward`` does, from place ``e`` on, for the few chunks that are so long."""
        layer, first = arcs.layer, arcs.first
        for c in range(int(layer[e + 1] - layer[e])):
            nodes = (layer[:-1] + c)[layer[:-1] + c < layer[1:]]
            ways = total[nodes[:e]].tolist()
            for node in nodes[e:].tolist():
                a, b = int(first[node]), int(first[node + 1])
                parts = [w * ways[-k] for k, w in zip(arcs.back[a:b].tolist(), weight[a:b].tolist())]
                whole = sum(parts)
                weight[a:b] = [x / whole for x in parts]
                ways.append(whole)
                if whole < TINY:  # keep what can still be reached in range
                    ways[-self.tree.width - 1 :] = [x / whole for x in ways[-self.tree.width - 1 :]]

    def encode(self, keys: list, texts: list[str], seed: int = SEED) -> list[np.ndarray]:
        """Ids of each text, sampled backwards for all chunks of all texts at once."""
        if not any(texts):
            return [np.zeros(0, dtype=np.int32) for _ in texts]
        codes, kind, starts, lengths, counts = self._chunks(texts)
        at, active, chunk = self._distinct(kind, starts, lengths)
        arcs, key = self._lattice(kind, starts[at], lengths[at])
        row = mix(np.array([zlib.crc32(str(k).encode()) for k in keys], dtype=np.uint64) + _U(seed << 32))
        number = np.arange(len(starts)) - np.repeat(np.cumsum(counts) - counts, counts)
        state = mix(np.repeat(row, counts) + mix(number.astype(np.uint64) + _U(1)))
        place, state = lengths[active] - 1, state[active]
        picked, steps = [], np.array([0], dtype=np.uint64)
        made = np.zeros(len(starts), dtype=np.int64)
        while len(active):
            u = (mix(state + steps * _U(0x9E3779B97F4A7C15)) >> _U(64 - int(_SHARE_BITS))).astype(np.int64)
            arc = np.searchsorted(key, ((arcs.layer[place] + chunk) << _SHARE_BITS) + u, side="right")
            got = arcs.piece[arc]
            picked.append((active, got))
            made[active] += 1
            place = place - arcs.back[arc]
            more = place >= 0
            active, chunk, place, state = active[more], chunk[more], place[more], state[more]
            steps = steps + _U(1)
        # from each chunk's end backwards
        last = np.cumsum(made) - 1
        ids, owner = np.empty(int(made.sum()), dtype=np.int32), np.repeat(np.arange(len(starts)), made)
        for k, (some, got) in enumerate(picked):
            ids[last[some] - k] = got
        odd = np.flatnonzero(ids < 0)
        if len(odd):  # byte pieces of characters without a piece; such a character is a chunk of its own
            spelled = [self.byte[list(chr(c).encode("utf-8", "surrogatepass"))] for c in codes[starts[owner[odd]]].tolist()]
            times = np.ones(len(ids), dtype=np.int64)
            times[odd] = [len(s) for s in spelled]
            wide = np.repeat(ids, times)
            wide[np.repeat(ids < 0, times)] = np.concatenate(spelled)
            ids, owner = wide, np.repeat(owner, times)
        return np.split(ids, np.searchsorted(owner, np.cumsum(counts)[:-1]))

    def decode(self, ids) -> str:
        parts = self.bytes_of
        return b"".join([parts[i] for i in ids]).decode("utf-8", "surrogatepass")


def sampler(path: str, temperature: float = TEMPERATURE) -> Sampler:
    return base.held(("sampler", path, temperature), lambda: Sampler(path, temperature))


def _groups(texts: list[str | None]):
    """(from, to) of runs of texts of about ``GROUP_CHARS`` characters together, one text at least."""
    lo = 0
    while lo < len(texts):
        hi, size = lo, 0
        while hi < len(texts) and (hi == lo or size + len(texts[hi] or "") <= GROUP_CHARS):
            size += len(texts[hi] or "")
            hi += 1
        yield lo, hi
        lo = hi


def encode(docs: DataFrame, vocabulary: str | None = None, key: str = "doc_id", seed: int = SEED, temperature: float = TEMPERATURE) -> DataFrame:
    """key, ids: a sampled segmentation of each whole text."""
    base.ship(docs.sparkSession)
    path = vocabulary or default_vocabulary()

    def run(batches):
        s = sampler(path, temperature)
        for b in batches:
            keys, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            for lo, hi in _groups(texts):
                got = s.encode(keys[lo:hi], [t or "" for t in texts[lo:hi]], seed)
                values = pa.array(np.concatenate([*got, np.zeros(0, dtype=np.int32)]))
                null = np.array([t is None for t in texts[lo:hi]])
                ends = np.concatenate([[0], np.cumsum([len(g) for g in got])]).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(ends, mask=np.append(null, False)), values)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), ids], names=[key, "ids"])

    schema = docs.select(key).schema.add("ids", ArrayType(IntegerType()))
    return docs.select(key, F.col("text").cast("string")).mapInArrow(run, schema)


def decode(rows: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """The same columns with ``ids`` turned back into ``text``."""
    base.ship(rows.sparkSession)
    path = vocabulary or default_vocabulary()

    @F.pandas_udf("string")
    def back(ids):
        s = sampler(path)
        return ids.map(lambda x: None if x is None else s.decode(x))

    return rows.withColumn("text", back("ids")).drop("ids")


def op3_sampled_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's sampled ids, their number and checksum, and whether decoding gave the text back."""
    docs = base.table(spark, sf_dir, "documents")
    base.ship(spark)
    path = default_vocabulary()

    def run(batches):
        s = sampler(path)
        for b in batches:
            keys, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            for lo, hi in _groups(texts):
                got = s.encode(keys[lo:hi], [t or "" for t in texts[lo:hi]])
                same = [s.decode(g.tolist()) == (t or "") for g, t in zip(got, texts[lo:hi])]
                n, crc = [len(g) for g in got], [zlib.crc32(g.astype("<u4").tobytes()) for g in got]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(n, pa.int64()), pa.array(crc, pa.int64()), pa.array(same)], names=["doc_id", "n_pieces", "ids_crc32", "lossless"])

    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, "doc_id long, n_pieces long, ids_crc32 long, lossless boolean")
