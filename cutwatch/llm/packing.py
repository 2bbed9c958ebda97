"""Sum-of-squares online packing of token sequences into windows.

Documents arrive one by one in each partition. Full windows are cut off a long document; the rest, r tokens, goes to
the fill level h (0: a new window) that makes the sum of squared counts of partially filled windows least, after which
one window moves from level h to h + r in the level array. Open windows are bounded: when there are ``max_open``, and
at the end of a partition, the emptiest windows are cut to fill the gaps of the fullest, so at most one window of each
settling stays open, and the last of a partition is divided into powers of two, which need no padding.

Windows belong to one partition, so there is no shuffle; a sequence id is ``partition * 2^32 + number`` and a task that
runs again over the same split gives the same rows. Nulls: a null text is an empty document, one end id; null and
repeated document ids pass through. Empty partitions give nothing.
"""

from __future__ import annotations

import base64
import json
import re
import zlib
from collections.abc import Iterator

import numpy as np
from cutwatch import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutwatch.llm.byte_bpe import Chunks, chunks_of, texts_of

#: The same vocabulary in two formats; both give the same ids (see tests), the second faster. Only the first lists the
#: added tokens, which are looked for in a text before its other parts are encoded.
VOCABULARY, RANKS = "byte_bpe_50k.json", "byte_bpe_50k.tiktoken"
END = np.array([0], dtype="<u4").tobytes()


class Packer:
    """Windows of one partition. ``add`` and ``close`` yield closed pieces:
    (document row, start, ids, tokens of the document, window, offset)."""

    def __init__(self, size: int, max_open: int):
        self.size, self.max_open = size, max_open
        self.price = np.ones(size + 1, dtype=np.int64)  # 2 * windows at this level + 1
        self.price[size] = 0  # a full window costs nothing
        self.at_level: list[list[int]] = [[] for _ in range(size + 1)]
        self.open: dict[int, list[tuple]] = {}
        self.next = 0

    def _level(self, r: int) -> int:
        """Fill level for r tokens: least sum of squares, the fullest among equals."""
        h = np.arange(1, self.size - r + 1)
        there, then = self.price[1 : self.size - r + 1], self.price[1 + r :]
        cost = np.where(there > 1, then - there + 2, np.iinfo(np.int64).max)
        if len(h) == 0:
            return 0
        best = len(cost) - 1 - int(np.argmin(cost[::-1]))
        return int(h[best]) if cost[best] <= self.price[r] else 0

    def _window(self) -> int:
        self.next += 1
        return self.next - 1

    def _shut(self, window: int, pieces: list[tuple]) -> Iterator[tuple]:
        offset = 0
        for row, start, ids, total in pieces:
            yield row, start, ids, total, window, offset
            offset += len(ids) // 4

    def add(self, row, ids: bytes) -> Iterator[tuple]:
        n, start = len(ids) // 4, 0
        while n - start >= self.size:
            yield from self._shut(self._window(), [(row, start, ids[4 * start : 4 * (start + self.size)], n)])
            start += self.size
        if (r := n - start) == 0:
            return
        h = self._level(r)
        if h:
            window = self.at_level[h].pop()
            self.price[h] -= 2
        else:
            window = self._window()
            self.open[window] = []
        self.open[window].append((row, start, ids[4 * start :], n))
        if h + r == self.size:
            yield from self._shut(window, self.open.pop(window))
        else:
            self.at_level[h + r].append(window)
            self.price[h + r] += 2
        if len(self.open) >= self.max_open:
            yield from self._settle()

    def _settle(self) -> Iterator[tuple]:
        """Cuts the emptiest windows into the gaps of the fullest, until one is left, which stays open."""
        fill = {w: h for h, ws in enumerate(self.at_level) for w in ws}
        order = sorted(self.open, key=lambda w: (-fill[w], w))
        i, j = 0, len(order) - 1
        while i < j:
            to, give = order[i], order[j]
            row, start, ids, total = self.open[give].pop()
            gap, has = self.size - fill[to], len(ids) // 4
            moved = min(gap, has)
            if moved < has:  # the head stays, the tail moves
                self.open[give].append((row, start, ids[: 4 * (has - moved)], total))
            self.open[to].append((row, start + has - moved, ids[4 * (has - moved) :], total))
            fill[to] += moved
            fill[give] -= moved
            if fill[to] == self.size:
                yield from self._shut(to, self.open.pop(to))
                i += 1
            if fill[give] == 0:
                del self.open[give]
                j -= 1
        self.at_level = [[] for _ in range(self.size + 1)]
        self.price[: self.size] = 1
        for w in self.open:
            self.at_level[fill[w]].append(w)
            self.price[fill[w]] += 2

    def close(self) -> Iterator[tuple]:
        yield from self._settle()
        for pieces in self.open.values():
            left = sum(len(p[2]) // 4 for p in pieces)
            while left:
                part, taken = 1 << (left.bit_length() - 1), []
                left -= part
                while part:
                    row, start, ids, total = pieces.pop(0)
                    use = min(part, len(ids) // 4)
                    taken.append((row, start, ids[: 4 * use], total))
                    if 4 * use < len(ids):
                        pieces.insert(0, (row, start + use, ids[4 * use :], total))
                    part -= use
                yield from self._shut(self._window(), taken)
        self.open = {}


def _encoder(path: str):
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary


def added_tokens(path: str) -> dict[str, int]:
    """The added tokens of a vocabulary file and their ids."""
    with open(path, encoding="utf-8") as f:
        tokens = json.load(f)["added_tokens"]
    if any(x["single_word"] or x["lstrip"] or x["rstrip"] for x in tokens):
        raise ValueError("added tokens that depend on their surroundings are not supported")
    return {x["content"]: x["id"] for x in tokens}


def whole_ids(table: Chunks, text: str, added: dict[str, int]) -> bytes:
    """Packed ids of a text: its added tokens (the leftmost, and the longest there) by their ids, the parts between apart."""
    if not any(x in text for x in added):
        return table.ids(text)
    cut = re.split("(" + "|".join(map(re.escape, sorted(added, key=len, reverse=True))) + ")", text)
    return b"".join(np.array([added[x]], dtype="<u4").tobytes() if i % 2 else table.ids(x) for i, x in enumerate(cut))


def pack(docs: DataFrame, id: str = "doc_id", text: str = "text", size: int = 1024, max_open: int = 1024, ranks_path: str | None = None, with_ids: bool = True) -> DataFrame:
    """Pieces (id, start, length, ids_crc32, doc_tokens, sequence_id, offset[, ids array<int>]) of all documents.

    A document is its text's ids and the end id 0; strings of the vocabulary's added tokens get those tokens' ids, while
    a vocabulary given by ``ranks_path`` has none. ``max_open`` bounds a task's open windows, and so its memory, to
    ``max_open * size`` ids.
    """
    path = ranks_path or _tokenizer_assets.path(RANKS)
    added = {} if ranks_path else added_tokens(_tokenizer_assets.path(VOCABULARY))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, packer = chunks_of((path, "pack"), lambda: _encoder(path)), Packer(size, max_open)
        base = TaskContext.get().partitionId() << 32

        def rows(pieces: list[tuple]) -> pa.RecordBatch:
            long = lambda xs: pa.array(xs, pa.int64())
            cols = [pa.array([p[0] for p in pieces], kind), long([p[1] for p in pieces]), long([len(p[2]) // 4 for p in pieces]), long([zlib.crc32(p[2]) for p in pieces]), long([p[3] for p in pieces]), long([base + p[4] for p in pieces]), long([p[5] for p in pieces])]
            if with_ids:
                cols.append(pa.array([np.frombuffer(p[2], "<u4").astype(np.int32) for p in pieces], pa.list_(pa.int32())))
            return pa.RecordBatch.from_arrays(cols, names)

        kind, done = pa.int64(), []
        for b in batches:
            kind = b.column(0).type
            for row, t in zip(b.column(0).to_pylist(), texts_of(b), strict=True):
                done += packer.add(row, whole_ids(table, t, added) + END)
                if len(done) >= 4096:
                    yield rows(done)
                    done = []
        done += packer.close()
        if done:
            yield rows(done)

    names = ["_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] + ["ids"] * with_ids
    given = docs.select(F.col(id).alias("_id"), F.coalesce(text, F.lit("")).alias("_text"))
    kind = given.schema["_id"].dataType.simpleString()
    types = f"_id {kind}, " + ", ".join(f"{n} long" for n in names[1:7]) + ", ids array<int>" * with_ids
    return given.mapInArrow(run, types).withColumnRenamed("_id", id)
