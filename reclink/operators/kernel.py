"""Pairs of sets of bits that reach a cut, by an array kernel over tiles of packed words.

A score of ``lo`` allows two rows of a and b bits at most ``(a + b) * (10000 - lo) / 10000`` bits that only one of them
has.  The first packed word alone tells for nearly all pairs that there are more; only the others are compared in full.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a tile's sides: what a tile makes stays in a core's cache.
TILE_L, TILE_R = 16, 8192
#: Left rows that are compared with a whole right side at once, rows of one last word from which that word is compared
#: first, and the share of right rows it may leave for that to pay.
HELD_ROWS, SHARED_ROWS, SHARE_LEFT = 250_000, 4, 0.125
#: Rows of a cell's side: two cells are one task's work.
CELL_ROWS = 40_000
#: Pairs that a kernel holds before it hands them on.
BATCH_PAIRS = 200_000


def pack(words: Sequence[np.ndarray], widths: Sequence[int]) -> np.ndarray:
    """The words' bits in as few words of 64 bits as they need: an array of words by rows."""
    n = len(words[0])
    out, at = [np.zeros(n, dtype=np.uint64)], 0
    for w, width in zip(words, widths):
        w = w.astype(np.int64).view(np.uint64)
        out[-1] |= w << np.uint64(at)
        if at + width > 64:
            out.append(w >> np.uint64(64 - at))
            at = at + width - 64
        elif at + width == 64:
            out.append(np.zeros(n, dtype=np.uint64))
            at = 0
        else:
            at += width
    return np.stack(out[:-1] if at == 0 and len(out) > 1 else out)


class Side:
    """Rows of one side in the order of their sizes: numbers, packed words, bits set, and sizes (of the sets themselves,
    where the bits are only signatures of them)."""

    def __init__(self, ids: np.ndarray, packed: np.ndarray, size: np.ndarray | None = None):
        ones = np.bitwise_count(packed).sum(0).astype(np.int64)
        size = ones if size is None else size.astype(np.int64)
        order = np.argsort(size, kind="stable")
        self.ids, self.words, self.ones, self.size = ids[order], np.ascontiguousarray(packed[:, order]), ones[order], size[order]

    def take(self, rows: np.ndarray) -> Side:
        """Some of the rows, in the order given; ``pairs`` takes them ``sorted``."""
        out = object.__new__(Side)
        out.ids, out.words, out.ones, out.size = self.ids[rows], np.ascontiguousarray(self.words[:, rows]), self.ones[rows], self.size[rows]
        return out

    def sorted(self) -> Side:
        return self.take(np.argsort(self.size, kind="stable"))


def _places(held: np.ndarray, n: int) -> np.ndarray:
    """Where the first ``n`` of ``held`` are true, which few are: looked for in eights.  ``held`` has room up to a whole eight."""
    held[n : -(-n // 8) * 8] = False
    some = np.flatnonzero(held[: -(-n // 8) * 8].view(np.uint64))
    which, place = np.nonzero(held[: -(-n // 8) * 8].reshape(-1, 8)[some])
    return some[which] * 8 + place


def pairs(left: Side, right: Side, lo: int, tile: int = TILE_L) -> Iterator[tuple[np.ndarray, ...]]:
    """id_l, id_r, common bits and the sizes of all pairs that may reach ``lo``: where sizes are counts of bits, those that do."""
    bits, ones, low = (np.empty(-(-tile * TILE_R // 8) * 8, dtype=kind) for kind in (np.uint64, np.uint8, np.bool_))  # made once: new arrays cost more
    for at in range(0, len(left.ids), tile):
        ls = left.size[at : at + tile]
        l = left.words[:, at : at + tile]
        # no partner with too few or too many elements can reach the cut
        first = np.searchsorted(right.size, -(-int(ls[0]) * lo // (20000 - lo)))
        last = np.searchsorted(right.size, int(ls[-1]) * (20000 - lo) // lo, side="right")
        for to in range(first, last, TILE_R):
            end = min(last, to + TILE_R)
            most = (int(ls[-1]) + int(right.size[end - 1])) * (10000 - lo) // 10000
            shape = len(ls), end - to
            x, n, near = (held[: shape[0] * shape[1]].reshape(shape) for held in (bits, ones, low))
            np.bitwise_xor(l[0][:, None], right.words[0, to:end][None, :], out=x)
            np.less_equal(np.bitwise_count(x, out=n), min(most, 255), out=near)
            hit = _places(low, near.size)
            if not len(hit):
                continue
            i, j = np.divmod(hit, end - to)
            j += to
            i += at
            apart = sum(np.bitwise_count(x[i] ^ y[j]).astype(np.int64) for x, y in zip(left.words, right.words))
            total = left.size[i] + right.size[j]
            good = (10000 * (total - apart) >= lo * total) & (total > 0)
            i, j, apart = i[good], j[good], apart[good]
            if len(i):
                yield left.ids[i], right.ids[j], (left.ones[i] + right.ones[j] - apart) // 2, left.size[i], right.size[j]


def pairs_by_word(left: Side, right: Side, lo: int) -> Iterator[tuple[np.ndarray, ...]]:
    """What ``pairs`` finds of sides whose sizes are counts of bits.  Left rows that share their last packed word (as all
    do of one birth and a missing city) compare it once with the right side's: if few right rows are near enough in that
    word alone, only those are compared with them, and else the rows go the plain way."""
    if len(left.words) < 2 or not len(left.ids) or not len(right.ids):
        yield from pairs(left, right, lo)
        return
    right = right.take(np.argsort(right.words[-1], kind="stable"))
    words, first = np.unique(right.words[-1], return_index=True)
    many = np.diff(first, append=len(right.ids))
    widest = np.maximum.reduceat(right.size, first)
    ordered = right.sorted()
    bits, ones = np.empty(len(words), dtype=np.uint64), np.empty(len(words), dtype=np.uint8)
    bounds: dict[int, np.ndarray] = {}
    order = np.argsort(left.words[-1], kind="stable")
    keys, start, rows = np.unique(left.words[-1][order], return_index=True, return_counts=True)
    plain = np.ones(len(left.ids), dtype=np.bool_)
    for k in np.flatnonzero(rows >= SHARED_ROWS):
        own = order[start[k] : start[k] + rows[k]]
        size = int(left.size[own].max())
        if size not in bounds:  # as many as sizes
            bounds[size] = np.minimum((size + widest) * (10000 - lo) // 10000, 255).astype(np.uint8)
        np.bitwise_count(np.bitwise_xor(words, keys[k], out=bits), out=ones)
        near = np.flatnonzero(ones <= bounds[size])
        n = many[near]
        total = int(n.sum())
        if total > SHARE_LEFT * len(right.ids):
            continue
        plain[own] = False
        if total:
            at = np.repeat(first[near] - (np.cumsum(n) - n), n) + np.arange(total)
            yield from pairs(left.take(own).sorted(), right.take(at).sorted(), lo)
    yield from pairs(left.take(np.flatnonzero(plain)).sorted(), ordered, lo)


NAMES = ["id_l", "id_r", "h", "a", "b"]
SCHEMA = ", ".join(f"{c} long" for c in NAMES)


def batches(found: Iterator[tuple[np.ndarray, ...]]) -> Iterator[pa.RecordBatch]:
    """What ``pairs`` finds, in batches of about ``BATCH_PAIRS``."""
    held, n = [], 0
    for part in found:
        held.append(part)
        n += len(part[0])
        if n >= BATCH_PAIRS:
            yield _batch(held)
            held, n = [], 0
    yield _batch(held)


def _batch(held) -> pa.RecordBatch:
    columns = [np.concatenate(c) for c in zip(*held)] if held else [np.zeros(0, dtype=np.int64)] * len(NAMES)
    return pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in columns], names=NAMES)


def numpy_words(table, words: Sequence[str]) -> list[np.ndarray]:
    return [table.column(w).to_numpy() for w in words]


def by_cells(left: DataFrame, right: DataFrame, words: Sequence[str], widths: Sequence[int], lo: int, block: bool, size: str | None = None, policy: str = "default") -> DataFrame:
    """id_l, id_r, h, a, b of all pairs, or those of equal ``block``, that ``pairs`` finds.  Sides of any size: the rows of a
    block are dealt by hash into cells of about ``CELL_ROWS``, and every cell of the one side meets every one of the other.
    ``size`` names a column of sizes, where bits are signatures; ``policy`` is that of ``linkage.probabilistic``."""
    columns = ["id", *words, *([size] if size else []), *(["has"] if policy != "default" else [])]
    key = F.col("block") if block else F.lit("")
    l, r = (d.select(key.alias("_block"), *columns).where("_block is not null") for d in (left, right))
    counted = lambda d, n: d.groupBy("_block").agg(F.ceil(F.count("*") / CELL_ROWS).cast("long").alias(n))
    cells = counted(l, "_p").join(counted(r, "_q"), "_block")  # a row per block
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    l, r = l.join(cells, "_block"), r.join(cells, "_block")
    l = l.select("_block", F.pmod(F.xxhash64("id"), F.col("_p")).alias("_i"), every("_q").alias("_j"), *columns)
    r = r.select("_block", every("_p").alias("_i"), F.pmod(F.xxhash64("id"), F.col("_q")).alias("_j"), *columns)

    def side(t: pa.Table, known: int | None = None) -> Side:
        held = [w if known is None or known >> i & 1 else np.zeros_like(w) for i, w in enumerate(numpy_words(t, words))]
        return Side(t.column("id").to_numpy(), pack(held, widths), t.column(size).to_numpy() if size else None)

    def kinds(t: pa.Table) -> list[tuple[int, pa.Table]]:
        has = t.column("has").to_numpy()
        return [(int(k), t.filter(pa.array(has == k))) for k in np.unique(has)]

    def found(x: pa.Table, y: pa.Table) -> Iterator[tuple[np.ndarray, ...]]:
        if policy == "default":
            yield from pairs(side(x), side(y), lo)
            return
        for hl, l in kinds(x):
            for hr, r in kinds(y):
                both = policy == "pairwise_drop"  # what one side misses leaves both, or has no bits on that side
                yield from pairs(side(l, hl & hr if both else hl), side(r, hl & hr if both else hr), lo)

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        return pa.Table.from_batches(batches(found(x, y)))

    cell = ["_block", "_i", "_j"]
    return l.groupBy(*cell).cogroup(r.groupBy(*cell)).applyInArrow(run, SCHEMA)
