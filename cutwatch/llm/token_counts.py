"""Greedy word-piece counts by a longest-match automaton that never looks back.

The vocabulary is a trie with two roots: pieces that begin a word, and pieces that continue one. Where no longer piece
can follow, the automaton pops the pieces that the greedy rule has fixed by now and moves along a failure link to the
state of what is left; both the link and the number of popped pieces are computed once for each state. So every byte
of a word is read once and no piece is built. A word that cannot be cut counts as one unknown piece.

Counts of distinct words are remembered in a bounded table of each worker. Nulls: a null text counts as empty; null
and repeated ids pass through row by row; empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from cutwatch import _tokenizer_assets
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutwatch.llm.byte_bpe import load_ranks
from cutwatch.llm.memo import Memo, kept
from cutwatch.llm.words import utf8


class LongestMatch:
    """Counts the pieces of words, bytes in and an integer out; -1 for a word that cannot be cut."""

    def __init__(self, first: Iterable[bytes], inner: Iterable[bytes]):
        self.go: dict[int, int] = {}  # state * 256 + byte -> state
        ends, order = set(), []
        n = 2
        for root, pieces in ((0, first), (1, inner)):
            for piece in pieces:
                at = root
                for c in piece:
                    to = self.go.get(at * 256 + c)
                    if to is None:
                        to = self.go[at * 256 + c] = n
                        order.append((len(order), at, c, to))
                        n += 1
                    at = to
                if piece:
                    ends.add(at)
        depth = [0] * n
        for _, at, _, to in order:
            depth[to] = depth[at] + 1
        self.link, self.pops = [-1] * n, [0] * n
        for _, at, c, to in sorted(order, key=lambda x: (depth[x[3]], x[0])):
            if to in ends:
                self.link[to], self.pops[to] = 1, 1
                continue
            popped, back = self.pops[at], self.link[at]
            while back >= 0 and (on := self.go.get(back * 256 + c)) is None:
                popped += self.pops[back]
                back = self.link[back]
            if back >= 0:
                self.link[to], self.pops[to] = on, popped

    def count(self, word: bytes) -> int:
        go, link, pops = self.go, self.link, self.pops
        at = n = 0
        for c in word:
            while (to := go.get(at * 256 + c)) is None:
                if link[at] < 0:
                    return -1
                n += pops[at]
                at = link[at]
            at = to
        while at > 1:
            if link[at] < 0:
                return -1
            n += pops[at]
            at = link[at]
        return n


def pieces_of(ranks: Iterable[bytes]) -> tuple[list[bytes], list[bytes]]:
    """Word pieces of a byte-level vocabulary: those after a space begin a word, those without one continue it."""
    spaced = [p for p in ranks if p[:1] == b" " and p[1:].split() == [p[1:]]]
    return [p[1:] for p in spaced], [p for p in ranks if p.split() == [p]]


def token_counts(docs: DataFrame, id: str = "doc_id", text: str = "text", ranks_path: str | None = None) -> DataFrame:
    """(id, n_words, n_tokens, n_unknown) of every whole text; an unknown word counts as one token."""
    path = ranks_path or _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    ranks = docs.sparkSession.sparkContext.broadcast(list(load_ranks(path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = kept("tokens", path, lambda: Memo(LongestMatch(*pieces_of(ranks.value)).count))
        for b in batches:
            words, tokens, unknown = [], [], []
            for raw in b.column("_text").to_pylist():
                known.trim()
                own = raw.split()
                counts = list(map(known.__getitem__, own))
                lost = counts.count(-1)
                words.append(len(own)), unknown.append(lost), tokens.append(sum(counts) + 2 * lost)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(x, pa.int64()) for x in (words, tokens, unknown))], ["_id", "n_words", "n_tokens", "n_unknown"])

    given = docs.select(F.col(id).alias("_id"), utf8(text).alias("_text"))
    return given.mapInArrow(run, f"_id {given.schema['_id'].dataType.simpleString()}, n_words long, n_tokens long, n_unknown long").withColumnRenamed("_id", id)
