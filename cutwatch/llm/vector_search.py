"""Exact top-k search by inner product over a pivot-distance index.

Components are scaled to integers, ``floor(scale * x)``. A vector x is lifted by one component,
``sqrt(M - |x|^2)`` with M the largest squared norm, so that all lifted vectors lie on one sphere and, for a query q
(lifted by 0), ``|q - x|^2 = |q|^2 + M - 2 <q, x>``: nearest means largest inner product. The index keys every vector
by its nearest pivot and its distance to it, and holds runs of the sorted keys, annuli, as blocks.

A block also keeps the nearest and farthest distance of its rows to every other pivot. The triangle inequality bounds
what a block can hold for a query by each pivot; the least of these bounds counts.

A search visits the annuli of a query's own pivot around its own distance first; the k-th score found there is its
floor. Then every task takes the annuli it reads in the order of their bounds, raises the floors by what it finds, and
stops a query where no bound is left above its floor. A block's vectors are decoded only when a query gets to them.
Scores are exact integers. ``Index.visited`` counts pairs of queries and blocks that were compared, and all pairs.

Queries go in passes of a bounded size, each broadcast over the blocks; only ids and scores come back, and a pass's
results go to the shared folder, so the plan does not grow with the passes. Every pass reads all blocks: exact search
costs queries times rows in the worst case, and vectors without structure come close to it.

Ids are integers of any width, returned as long. Vectors that are null, empty or hold a null or non-finite component
take no part, nor do null ids. Other columns are not read. Repeated ids count once, with the least of their vectors. Vectors compare with those of their own length only. Ties go to the smaller
id. Empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.sources.scratch import Scratch

#: Pivots of each vector length, the rows of least hash: a bounded sample.
PIVOTS = 32
#: Rows of an annulus block, and of a block of queries; query blocks that are broadcast at once.
BLOCK, QUERY_BLOCK, PASS = 256, 512, 16
_BLOCK = "dim int, pivot int, lo double, hi double, reach binary, ids binary, vectors binary"


def scaled(vectors: DataFrame, id: str, vector: str, scale: int) -> DataFrame:
    """(_id, v array<long>) of the rows that take part."""
    if vectors.schema[id].dataType.simpleString() not in ("tinyint", "smallint", "int", "bigint"):
        raise ValueError(f"{id} must be an integer column")
    x = F.col(vector).cast("array<double>")
    bad = F.exists(x, lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == float("inf")))
    sound = vectors.filter(F.col(id).isNotNull() & F.col(vector).isNotNull() & (F.size(vector) > 0)).filter(~bad)
    return sound.select(F.col(id).cast("long").alias("_id"), F.transform(x, lambda e: F.floor(e * scale).cast("long")).alias("v")).groupBy("_id").agg(F.min("v").alias("v"))


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy().reshape(-1, dim)


def _distances(v: np.ndarray, lift: np.ndarray, pivots: np.ndarray, pivot_lift: np.ndarray) -> np.ndarray:
    """Distances of lifted vectors (rows) to lifted pivots (columns)."""
    v, p = v.astype(np.float64), pivots.astype(np.float64)
    squared = (v * v).sum(1)[:, None] + (lift * lift)[:, None] + ((p * p).sum(1) + pivot_lift**2)[None, :] - 2 * (v @ p.T + lift[:, None] * pivot_lift[None, :])
    return np.sqrt(np.maximum(squared, 0))


class Index:
    """Blocks of annuli in the shared folder, and what a search needs to bound them."""

    def __init__(self, vectors: DataFrame, id: str = "vec_id", vector: str = "embedding", scale: int = 256):
        self.scratch = Scratch(vectors.sparkSession, "vectors")
        self.rows = self.scratch.save(scaled(vectors, id, vector, scale), "rows")
        norm = F.aggregate("v", F.lit(0.0), lambda a, e: a + e.cast("double") * e)
        sizes = self.rows.groupBy(F.size("v").alias("dim")).agg(F.max(norm).alias("m")).collect()  # one row a length
        self.largest = {r.dim: r.m for r in sizes}
        first = W.partitionBy(F.size("v")).orderBy(F.xxhash64("_id"), "_id")
        drawn = self.rows.withColumn("nth", F.row_number().over(first)).filter(F.col("nth") <= PIVOTS).select("v").collect()
        self.pivots = {d: np.array([r.v for r in drawn if len(r.v) == d], dtype=np.int64) for d in self.largest}
        self.blocks = self.scratch.save(self._blocks(self.rows, BLOCK), "blocks")
        sc = vectors.sparkSession.sparkContext
        self.visited = (sc.accumulator(0), sc.accumulator(0))

    def _lift(self, v: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(self.largest[v.shape[1]] - (v.astype(np.float64) ** 2).sum(1), 0))

    def _bounds(self) -> Index:
        """What workers need of this index."""
        out = object.__new__(Index)
        out.largest, out.pivots = self.largest, self.pivots
        return out

    def _blocks(self, rows: DataFrame, size: int, lift: bool = True) -> DataFrame:
        """Keys every row by nearest pivot and distance, sorts by the keys over all tasks, and cuts blocks."""
        own = self._bounds()

        def key(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                lengths = b.column("v").value_lengths().to_numpy()
                for d in np.unique(lengths):
                    part = b.filter(pa.array(lengths == d))
                    v = _matrix(part.column("v"), d)
                    p = own.pivots[d]
                    away = _distances(v, own._lift(v) if lift else np.zeros(len(v)), p, own._lift(p))
                    near = away.argmin(1)
                    yield pa.RecordBatch.from_arrays([part.column("_id"), part.column("v"), pa.array(np.full(len(v), d), pa.int32()), pa.array(near, pa.int32()), pa.array(away[np.arange(len(v)), near]), pa.array([x.tobytes() for x in away], pa.binary())], ["_id", "v", "dim", "pivot", "dist", "away"])

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held, of = [], None

            def shut() -> pa.RecordBatch:
                dist, away = [r[1] for r in held], np.stack([np.frombuffer(r[3]) for r in held])
                packed = [np.stack([away.min(0), away.max(0)]).tobytes(), np.array([r[0] for r in held], np.int64).tobytes(), np.array([r[2] for r in held], np.int64).tobytes()]
                return pa.RecordBatch.from_arrays([pa.array([of[0]], pa.int32()), pa.array([of[1]], pa.int32()), pa.array([min(dist)]), pa.array([max(dist)]), *(pa.array([x], pa.binary()) for x in packed)], ["dim", "pivot", "lo", "hi", "reach", "ids", "vectors"])

            for b in batches:
                v = b.column("v")
                flat, at = v.values.to_numpy(), v.offsets.to_numpy()
                for i, row in enumerate(zip(b.column("_id").to_pylist(), b.column("dist").to_pylist(), b.column("away").to_pylist(), b.column("dim").to_pylist(), b.column("pivot").to_pylist(), strict=True)):
                    if held and (row[3:] != of or len(held) >= size):
                        yield shut()
                        held = []
                    of = row[3:]
                    held.append((row[0], row[1], flat[at[i] : at[i + 1]], row[2]))
            if held:
                yield shut()

        keyed = rows.mapInArrow(key, "_id long, v array<long>, dim int, pivot int, dist double, away binary")
        return keyed.repartitionByRange("dim", "pivot", "dist", F.xxhash64("_id")).sortWithinPartitions("dim", "pivot", "dist", "_id").mapInArrow(cut, _BLOCK)

    def search(self, queries: DataFrame, k: int) -> DataFrame:
        """(query_id, rank, vec_id, score): the k best rows for every id of ``queries`` (a column _id)."""
        own = self._bounds()
        wanted = queries.select(F.col("_id").cast("long").alias("_id")).distinct()
        asked = self._blocks(self.rows.join(wanted, "_id", "left_semi"), QUERY_BLOCK, lift=False)
        asked = asked.drop("reach").toDF("dim", "q_pivot", "q_lo", "q_hi", "q_ids", "q_vectors")
        asked = self.scratch.save(asked.withColumn("no", F.xxhash64("q_ids")), "queries")
        # numbers of the blocks alone, not their vectors, pass one task
        turn = asked.select("no").distinct().withColumn("pass", F.floor((F.row_number().over(W.orderBy("no")) - 1) / PASS))
        asked = self.scratch.save(asked.join(turn, "no"), "passes")
        n_passes = asked.agg(F.max("pass") + 1).first()[0] or 0

        spark, types, best = self.rows.sparkSession, "query_id long, vec_id long, score long", W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        top = lambda df: df.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k)
        sc = spark.sparkContext
        for p in range(n_passes):
            # at most PASS * QUERY_BLOCK queries and, after the first visit, as many scores
            asking = sc.broadcast([r.asDict() for r in asked.filter(F.col("pass") == p).collect()])
            near = self.scratch.save(top(self.blocks.mapInArrow(_visit(own, asking, None, k, self.visited), types)), f"own-{p}")
            floors = sc.broadcast({r.query_id: r.score for r in near.filter(F.col("rank") == k).select("query_id", "score").collect()})
            found = near.drop("rank").union(self.blocks.mapInArrow(_visit(own, asking, floors, k, self.visited), types))
            self.scratch.save(top(found).withColumn("rank", F.col("rank").cast("int")), f"found/pass={p}")
            asking.destroy()
            floors.destroy()
        if not n_passes:
            return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
        every = spark.read.schema(types + ", rank int").parquet(*(f"{self.scratch.root}/found/pass={p}" for p in range(n_passes)))
        return every.select("query_id", "rank", "vec_id", "score")


class _Best:
    """The k best hits so far of each query of one block of queries, and the floor that a hit must reach."""

    def __init__(self, ids: np.ndarray, floors: dict[int, int], k: int):
        self.ids, self.k = ids, k
        self.floor = np.array([floors.get(i, -(1 << 63)) for i in ids.tolist()], np.int64)
        self.hits: list[list[tuple[np.ndarray, np.ndarray]]] = [[] for _ in ids]

    def add(self, at: int, ids: np.ndarray, scores: np.ndarray) -> None:
        there = np.flatnonzero((scores >= self.floor[at]) & (ids != self.ids[at]))
        if not len(there):
            return
        own = [*self.hits[at], (ids[there], scores[there])]
        ids, scores = (np.concatenate(x) for x in zip(*own, strict=True))
        first = np.lexsort((ids, -scores))[: self.k]
        self.hits[at] = [(ids[first], scores[first])]
        if len(first) == self.k:
            self.floor[at] = max(self.floor[at], scores[first[-1]])

    def rows(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        for i, own in zip(self.ids, self.hits, strict=True):
            for ids, scores in own:
                yield np.full(len(ids), i), ids, scores


def _visit(index: Index, asking, floors, k: int, visited):
    """Task that meets its blocks of rows with the queries asked: in their own annuli without ``floors``, the k-th
    scores known, else in all others, in the order of their bounds, until none is above the floor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = [_Best(np.frombuffer(q["q_ids"], np.int64), floors.value if floors else {}, k) for q in asking.value]
        for b in batches:
            head = [b.column(c).to_numpy() for c in ("dim", "pivot", "lo", "hi")]
            for q, known in zip(asking.value, best, strict=True):
                dim, pivot, lo, hi = head
                own = (pivot == q["q_pivot"]) & (hi >= q["q_lo"]) & (lo <= q["q_hi"])
                at = np.flatnonzero((dim == q["dim"]) & (own == (floors is None)))
                if len(at):
                    _meet(index, b, at, q, known, visited)
        rows = [x for known in best for x in known.rows()]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*rows, strict=True)], ["query_id", "vec_id", "score"])

    return run


def _meet(index: Index, b: pa.RecordBatch, at: np.ndarray, q: dict, known: _Best, visited) -> None:
    """One block of queries with the blocks ``at`` of a batch, nearest bound first."""
    d = q["dim"]
    m, pivots = index.largest[d], index.pivots[d]
    asked = np.frombuffer(q["q_vectors"], np.int64).reshape(-1, d)
    away = _distances(asked, np.zeros(len(asked)), pivots, index._lift(pivots))
    size = (asked.astype(np.float64) ** 2).sum(1)
    bounds = np.empty((len(at), len(asked)))
    for i, raw in enumerate(b.column("reach").take(pa.array(at)).to_pylist()):
        lo, hi = np.frombuffer(raw).reshape(2, -1)
        gap = np.maximum(0, np.maximum(lo - away, away - hi)).max(axis=1)
        bounds[i] = (size + m - gap**2) / 2
    bounds += np.abs(bounds) * 1e-9 + 1  # what rounding may take
    exact = m * 4 < 2.0**52  # doubles then hold every product and sum
    visited[1].add(bounds.size)
    for i in np.argsort(-bounds.max(axis=1), kind="stable"):
        into = np.flatnonzero(bounds[i] >= known.floor)
        if not len(into):
            continue
        visited[0].add(len(into))
        ids = np.frombuffer(b.column("ids")[at[i]].as_py(), np.int64)
        v = np.frombuffer(b.column("vectors")[at[i]].as_py(), np.int64).reshape(-1, d)
        scores = (asked[into].astype(np.float64) @ v.T.astype(np.float64)).astype(np.int64) if exact else asked[into] @ v.T
        for row, s in zip(into, scores, strict=True):
            known.add(row, ids, s)
