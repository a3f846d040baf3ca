"""Token counts: greedy longest-match word pieces counted by a linear automaton.

Method: a trie over the vocabulary, where each node carries a failure link and the number of pieces that taking the link
pops, both computed beforehand.  One pass over a word's characters follows children and, where none fits, links, adding
up the popped counts: the number of greedy longest-match pieces comes out without building any piece and without going
back over a character.  Words' counts are kept in a bounded cache.

The vocabulary's pieces with the word mark begin a word, those without continue one.  A word that has no such
segmentation is one unknown token.

Edge cases: null and empty texts count 0; white space counts nothing; a very long text or word is counted whole, a word
in one pass; repeated rows each give their row; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from collections import deque

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import base
from .langid import default_vocabulary

MARK = "▁"
WORD_CACHE = 400_000


class Automaton:
    """Trie, failure links and popped counts.  Node 0 begins a word, node 1 continues one; link -1: no match."""

    def __init__(self, starts: list[str], inners: list[str]):
        self.kids: list[dict[str, int]] = [{}, {}]
        whole = [False, False]
        for root, pieces in ((0, starts), (1, inners)):
            for p in pieces:
                at = root
                for c in p:
                    if c not in self.kids[at]:
                        self.kids[at][c] = len(self.kids)
                        self.kids.append({})
                        whole.append(False)
                    at = self.kids[at][c]
                whole[at] = at > 1
        self.link, self.popped = [-1] * len(self.kids), [0] * len(self.kids)
        queue = deque([0, 1])
        while queue:
            at = queue.popleft()
            for c, kid in self.kids[at].items():
                if whole[kid]:  # the whole string is a piece: one is popped, go on inside the word
                    self.link[kid], self.popped[kid] = 1, 1
                else:  # pop what the parent's links pop until the character fits
                    z, n = self.link[at], self.popped[at]
                    while z >= 0 and c not in self.kids[z]:
                        n += self.popped[z]
                        z = self.link[z]
                    if z >= 0:
                        self.link[kid], self.popped[kid] = self.kids[z][c], n
                queue.append(kid)

    def count(self, word: str) -> int:
        """Number of greedy longest-match pieces; 1 for a word that has no segmentation."""
        kids, link, popped = self.kids, self.link, self.popped
        at = n = 0
        for c in word:
            while c not in kids[at]:
                n += popped[at]
                at = link[at]
                if at < 0:
                    return 1
            at = kids[at][c]
        while at != 1:
            n += popped[at]
            at = link[at]
            if at < 0:
                return 1
        return n


def pieces_of(path: str) -> tuple[list[str], list[str]]:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    own = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_byte(i) or sp.is_unknown(i))]
    return [p[1:] for p in own if p.startswith(MARK) and len(p) > 1], [p for p in own if MARK not in p]


class Counter:
    def __init__(self, path: str):
        self.automaton = Automaton(*pieces_of(path))
        self.words = base.BoundedCache(self.automaton.count, WORD_CACHE)

    def count(self, text: str) -> tuple[int, int]:
        words = text.split()
        return len(words), sum(map(self.words.__getitem__, words))


def counter(path: str) -> Counter:
    return base.held(("counter", path), lambda: Counter(path))


def count(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """doc_id, n_words, n_tokens of each whole text."""
    base.ship(docs.sparkSession)
    path = vocabulary or default_vocabulary()

    def run(batches):
        c = counter(path).count
        for b in batches:
            got = np.array([c(t.as_py() or "") for t in b.column(1)], dtype=np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got[:, 0]), pa.array(got[:, 1])], names=["doc_id", "n_words", "n_tokens"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, n_words long, n_tokens long")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of all documents."""
    return count(base.table(spark, sf_dir, "documents"))
