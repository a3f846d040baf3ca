"""Lattices of vocabulary pieces over many strings at once, as flat arrays.

Strings are ordered by length, the longest first.  A node is a place after a character of a string; nodes are numbered by
place, then by string, so that the nodes of a place stand together and a pass over the lattices is a loop over places.
An arc is a piece that ends in a node; arcs stand in the order of their nodes, the shortest first.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np

_U = np.uint64
_SPREAD = _U(0x9E3779B97F4A7C15)


class Arcs(NamedTuple):
    layer: np.ndarray  #: the first node of each place, and the number of nodes
    first: np.ndarray  #: the first arc of each node, and the number of arcs
    back: np.ndarray  #: per arc: characters of its piece
    piece: np.ndarray  #: per arc: its piece; -1: a character that is no piece
    source: np.ndarray  #: per arc: the node it starts in; -1: the string's beginning


class Pieces:
    """A vocabulary (piece -> number) as classes of characters and a tree of prefixes; class 0 is in no piece."""

    def __init__(self, pieces: dict[str, int]):
        chars = sorted({c for p in pieces for c in p})
        kind = {c: i + 1 for i, c in enumerate(chars)}
        self.kinds, self.width = len(chars) + 1, max(map(len, pieces), default=1)
        self.kind = np.zeros(0x110000, dtype=np.uint16 if self.kinds < 1 << 16 else np.int32)
        self.kind[[ord(c) for c in chars]] = np.arange(1, self.kinds)
        self.inside = {(kind[a], kind[b]) for p in pieces for a, b in zip(p, p[1:])}
        number: dict[str, int] = {"": 0}
        for p in sorted(pieces):
            for k in range(1, len(p) + 1):
                number.setdefault(p[:k], len(number))
        self.piece_at = np.full(len(number), -1, dtype=np.int32)
        edges = np.zeros((len(number) - 1, 2), dtype=np.int64)
        for p, n in number.items():
            if n:
                edges[n - 1] = number[p[:-1]] * self.kinds + kind[p[-1]], n
            if p in pieces:
                self.piece_at[n] = pieces[p]
        self.first_step = np.full(self.kinds, -1, dtype=np.int32)
        root = edges[:, 0] < self.kinds
        self.first_step[edges[root, 0]] = edges[root, 1]
        self._hash(edges[~root])

    def _hash(self, edges: np.ndarray) -> None:
        """(node and class, next node) as an open hash table, sparse enough for short probes."""
        bits = max(10, int(len(edges) * 6).bit_length())
        self.shift, self.mask = _U(64 - bits), (1 << bits) - 1
        self.edge, self.to = np.full(1 << bits, -1, dtype=np.int64), np.full(1 << bits, -1, dtype=np.int32)
        left, slot = np.arange(len(edges)), self._slot(edges[:, 0])
        while len(left):
            free = self.edge[slot] < 0
            took, first = np.unique(slot[free], return_index=True)
            mine = np.flatnonzero(free)[first]
            self.edge[took], self.to[took] = edges[left[mine], 0], edges[left[mine], 1]
            left, slot = np.delete(left, mine), np.delete(slot, mine)
            slot = np.where(self.edge[slot] >= 0, (slot + 1) & self.mask, slot)

    def _slot(self, step: np.ndarray) -> np.ndarray:
        return ((step.astype(np.uint64) * _SPREAD) >> self.shift).astype(np.int64)

    def _go(self, step: np.ndarray) -> np.ndarray:
        """The next node of each (node and class), -1 where the tree has none."""
        slot = self._slot(step)
        seen = self.edge[slot]
        out = np.where(seen == step, self.to[slot], -1)
        rest = np.flatnonzero((seen != step) & (seen >= 0))
        while len(rest):
            slot[rest] = (slot[rest] + 1) & self.mask
            seen = self.edge[slot[rest]]
            hit = seen == step[rest]
            out[rest[hit]] = self.to[slot[rest[hit]]]
            rest = rest[~hit & (seen >= 0)]
        return out

    def arcs(self, kind: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> Arcs:
        """Lattices of the strings that begin at ``starts`` of a sequence of classes; lengths fall and are 1 or more."""
        n = len(starts)
        places = np.arange(int(lengths[0]))
        layer = np.concatenate([[0], np.cumsum(np.searchsorted(-lengths, -places, side="left"))])
        string = np.repeat(np.arange(n), lengths)
        place = np.arange(len(string)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        own = kind[np.repeat(starts, lengths) + place]
        left = np.repeat(lengths, lengths) - place
        # all pieces that start at each place, by length; each character alone in any case
        begin, state = np.arange(len(string)), self.first_step[own]
        ends, found = [layer[place] + string], [np.where(state >= 0, self.piece_at[state], -1)]
        starting = [np.where(place > 0, layer[np.maximum(place, 1) - 1] + string, -1)]
        sizes = [1]
        for k in range(1, self.width):
            go = (state >= 0) & (left[begin] > k)
            begin, state = begin[go], state[go]
            if not len(begin):
                break
            state = self._go(state.astype(np.int64) * self.kinds + own[begin + k])
            hit = (self.piece_at[state] >= 0) & (state >= 0)
            b = begin[hit]
            ends.append(layer[place[b] + k] + string[b])
            found.append(self.piece_at[state[hit]])
            starting.append(starting[0][b])
            sizes.append(k + 1)
        # in order of the nodes they end in; a node has one arc of a length at most
        many = np.zeros(layer[-1], dtype=np.int64)
        for e in ends:
            many[e] += 1
        first = np.concatenate([[0], np.cumsum(many)])
        filled = first[:-1].copy()
        back, piece, source = np.empty(first[-1], dtype=np.int32), np.empty(first[-1], dtype=np.int32), np.empty(first[-1], dtype=np.int64)
        for e, k, p, s in zip(ends, sizes, found, starting):
            to = filled[e]
            back[to], piece[to], source[to] = k, p, s
            filled[e] += 1
        return Arcs(layer, first, back, piece, source)
