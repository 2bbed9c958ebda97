"""Byte-level BPE: encoding by ranked merges of the bytes of distinct words, decoding by concatenating pieces.

Two forms give the same ids:

* ``encode`` / ``decode_bytes`` work in Arrow batches: each distinct chunk of a worker's texts is folded once and
  remembered in a bounded table, so the fold's cost follows distinct words, not occurrences.
* ``encode_words`` is the fold as Spark higher-order functions over a column of words, with the ranks as a literal
  map. It suits word lists; over running text its interpreted lambdas cost a multiple of the Arrow form.

Nulls: a null text counts as empty (no ids, empty bytes). Any id column values, repeats and nulls included, pass
through row by row. Empty tables give empty results. Texts and words of any length are taken whole; long words use a
heap, so their cost stays n log n.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import json
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from cutwatch import _tokenizer_assets
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutwatch.llm.memo import LIMIT, Memo, kept

RANKS = "byte_bpe_multi_50k.tiktoken"
#: Bytes of each of a worker's two tables, chunks and words: folding a word anew costs far more than looking it up.
FOLDED = 96 << 20
#: Words above this many bytes are merged through a heap.
LONG = 80
#: The code points with Unicode's property White_Space, as a class body.
BLANK = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: No word of _tokenizer_assets.PATTERN crosses these bounds, so such chunks can be encoded apart.
CHUNK = re.compile(f" ?[^{BLANK}]+|[{BLANK}]+(?![^{BLANK}])|[{BLANK}]+")


def load_ranks(path: str) -> dict[bytes, int]:
    """Ranks of a file in the tiktoken format."""
    with open(path, "rb") as lines:
        return {base64.b64decode(word): int(rank) for word, rank in (x.split() for x in lines if x.strip())}


def fold(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one word: the neighbouring pair of lowest rank, leftmost first, merges until no pair has a rank."""
    if word in ranks:
        return [ranks[word]]
    if len(word) > LONG:
        return _fold_long(word, ranks)
    parts = [word[i : i + 1] for i in range(len(word))]
    pairs = [ranks.get(a + b) for a, b in zip(parts, parts[1:], strict=False)]
    while True:
        best = min((r for r in pairs if r is not None), default=None)
        if best is None:
            return [ranks[p] for p in parts]
        at = pairs.index(best)
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
        del pairs[at]
        if at:
            pairs[at - 1] = ranks.get(parts[at - 1] + parts[at])
        if at < len(pairs):
            pairs[at] = ranks.get(parts[at] + parts[at + 1])


def _fold_long(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    n = len(word)
    end, before = list(range(1, n + 1)), list(range(-1, n - 1))
    alive, heap = [True] * n, []

    def offer(i: int) -> None:
        j = end[i]
        if j < n and (r := ranks.get(word[i : end[j]])) is not None:
            heapq.heappush(heap, (r, i, j, end[j]))

    for i in range(n):
        offer(i)
    while heap:
        _, i, j, stop = heapq.heappop(heap)
        if not alive[i] or end[i] != j or not alive[j] or end[j] != stop:
            continue
        alive[j], end[i] = False, stop
        if stop < n:
            before[stop] = i
        offer(i)
        if before[i] >= 0:
            offer(before[i])
    ids, i = [], 0
    while i < n:
        ids.append(ranks[word[i : end[i]]])
        i = end[i]
    return ids


class Chunks(Memo):
    """Chunk of text -> its ids as little-endian unsigned 32-bit integers."""

    def __init__(self, of: Callable[[str], list[int]], limit: int = LIMIT):
        super().__init__(lambda chunk: np.array(of(chunk), dtype="<u4").tobytes(), limit)

    def ids(self, text: str, pattern: re.Pattern = CHUNK) -> bytes:
        self.trim()
        return b"".join(map(self.__getitem__, pattern.findall(text)))


class WordFold:
    """Encodes a chunk: cuts it into words by ``pattern`` and folds each distinct one once."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.cut, self.known = regex.compile(pattern).findall, Memo(lambda word: fold(word.encode(), ranks), FOLDED)

    def __call__(self, chunk: str) -> list[int]:
        self.known.trim()
        return [i for word in self.cut(chunk) for i in self.known[word]]


def chunks_of(key: tuple, of: Callable[[], Callable[[str], list[int]]], limit: int = LIMIT) -> Chunks:
    """The worker's table of chunks under ``key``, kept between its tasks."""
    return kept("bytes", key, lambda: Chunks(of(), limit))


def texts_of(batch: pa.RecordBatch, column: str = "_text") -> list[str]:
    return batch.column(column).cast(pa.string()).to_pylist()


def _worker_encoder(docs: DataFrame, path: str, pattern: str) -> Callable[[], Callable[[str], bytes]]:
    """Makes a worker's function from a text to its packed ids."""
    ranks = docs.sparkSession.sparkContext.broadcast(load_ranks(path))
    own = pattern == _tokenizer_assets.PATTERN

    def make() -> Callable[[str], bytes]:
        table = chunks_of((path, pattern), lambda: WordFold(ranks.value, pattern), FOLDED)
        words = CHUNK if own else regex.compile(pattern)
        return lambda text: table.ids(text, words)

    return make


def encode(docs: DataFrame, id: str = "doc_id", text: str = "text", ranks_path: str | None = None, pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """(id, ids binary: little-endian unsigned 32-bit): every whole text, without special tokens."""
    path = ranks_path or _tokenizer_assets.path(RANKS)
    encoder = _worker_encoder(docs, path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = encoder()
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(map(ids, texts_of(b)), pa.binary())], ["_id", "ids"])

    given = docs.select(F.col(id).alias("_id"), F.coalesce(text, F.lit("")).alias("_text"))
    kind = given.schema["_id"].dataType.simpleString()
    return given.mapInArrow(run, f"_id {kind}, ids binary").withColumnRenamed("_id", id)


def vocabulary(ranks: dict[bytes, int]) -> list[bytes]:
    """Piece of each id."""
    pieces = [b""] * (max(ranks.values(), default=-1) + 1)
    for piece, rank in ranks.items():
        pieces[rank] = piece
    return pieces


def decode_bytes(ids: bytes, pieces: list[bytes]) -> bytes:
    """Concatenates the pieces of packed ids."""
    return b"".join(map(pieces.__getitem__, np.frombuffer(ids, "<u4").tolist()))


def round_trip(docs: DataFrame, id: str = "doc_id", text: str = "text", ranks_path: str | None = None) -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256): encodes every text, decodes its ids again, and digests both, in one
    pass of one worker a task."""
    path = ranks_path or _tokenizer_assets.path(RANKS)
    encoder = _worker_encoder(docs, path, _tokenizer_assets.PATTERN)
    pieces = docs.sparkSession.sparkContext.broadcast(vocabulary(load_ranks(path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, sha = encoder(), lambda x: hashlib.sha256(x).hexdigest()
        for b in batches:
            found = [(len(x) // 4, sha(x), sha(decode_bytes(x, pieces.value))) for x in map(ids, texts_of(b))]
            n, own, back = zip(*found, strict=True) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(own, pa.string()), pa.array(back, pa.string())], ["_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    given = docs.select(F.col(id).alias("_id"), F.coalesce(text, F.lit("")).alias("_text"))
    kind = given.schema["_id"].dataType.simpleString()
    return given.mapInArrow(run, f"_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string").withColumnRenamed("_id", id)


def encode_words(word: Column, ranks: dict[bytes, int], slots: int = 1 << 14) -> Column:
    """Ids of a column of words (strings), by higher-order functions alone.

    The literal rank map is an array of small maps, entered by ``crc32`` of a piece's hex form, because a lookup in
    one Spark map scans it. The fold's state is the array of hex pieces; each step merges the best pair.
    """
    from zlib import crc32

    table: list[dict[str, int]] = [{} for _ in range(slots)]
    for piece, rank in ranks.items():
        key = piece.hex().upper()
        table[crc32(key.encode()) % slots][key] = rank
    literal = F.from_json(F.lit(json.dumps(table)), "array<map<string,int>>")
    rank = lambda h: F.get(literal, (F.crc32(h) % slots).cast("int"))[h]
    whole = F.hex(word.cast("binary"))
    n = F.octet_length(word)

    def step(parts: Column, _: Column) -> Column:
        pairs = F.transform(F.sequence(F.lit(0), F.size(parts) - 2), lambda i: rank(F.concat(F.get(parts, i), F.get(parts, i + 1))))

        def merged(p: Column) -> Column:
            at = F.array_position(p, F.array_min(p)).cast("int")
            joined = F.array(F.concat(F.get(parts, at - 1), F.get(parts, at)))
            return F.when(F.array_min(p).isNull(), parts).otherwise(F.concat(F.slice(parts, F.lit(1), at - 1), joined, F.slice(parts, at + 2, F.size(parts))))

        return F.when(F.size(parts) < 2, parts).otherwise(F.get(F.transform(F.array(pairs), merged), F.lit(0)))

    bytes_ = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.substring(whole, i * 2 + 1, F.lit(2)))
    folded = F.aggregate(F.sequence(F.lit(1), F.greatest(n - 1, F.lit(1))), bytes_, step, lambda parts: F.transform(parts, rank))
    return F.when(n == 0, F.array().cast("array<int>")).when(rank(whole).isNotNull(), F.array(rank(whole))).otherwise(folded)
