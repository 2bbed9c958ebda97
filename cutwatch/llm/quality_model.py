"""Quality classifier: random-indexing word vectors, pooled per document, under a two-layer network.

Words are lower-cased letter or digit runs and punctuation runs, plus a shape token for runs of capitals. A token has
one of ``SLOTS`` hashed rows and a sparse ternary index vector. One pass over the whole corpus adds up, for each row,
the index vectors of the neighbours of its tokens: integers, so sums do not depend on the order of tasks; each task
holds one matrix and writes it once. A second pass pools: the mean context vector and the mean index vector of a
document's tokens, and a few ratios of its shape.

The network (one hidden layer, numpy) learns from a bounded sample of labelled documents, those of least hash, at most
``MAX_LABELLED``. A fifth of these is set aside to fit the temperature that calibrates its probabilities.

Nulls: a null text counts as empty and gets the score of an empty text. Labels other than 0 or 1, and null ids, teach
nothing; several labels of one id count as several examples. With no usable label, or one kind only, every score is
the mean label (0.5 without any). Repeated rows each get their score. Empty tables give empty results.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutwatch.llm.memo import Memo, kept
from cutwatch.llm.words import utf8

SLOTS, DIM, NONZERO, REACH = 1 << 14, 64, 4, 2
#: Bounded sample of labelled rows.
MAX_LABELLED = 20_000
HIDDEN, EPOCHS, SEED = 32, 60, 11
#: Parts in which matrices travel: rows of one part are summed in one task.
PARTS = 16
#: Partial sums of a part that meet in the last step.
SALTS = 64
#: Tokens that are counted at once in a worker.
CHUNK = 1 << 20
TOKEN = re.compile(rb"[0-9A-Za-z\x80-\xff]+|[^0-9A-Za-z\x80-\xff\x20\x09-\x0D]+")


def _slot(token: bytes) -> int:
    kind = b"A" if len(token) > 1 and token.isupper() else b"9" if token.isdigit() else token.lower()
    return zlib.crc32(kind) % SLOTS


def token_slots(raw: bytes) -> np.ndarray:
    """Row numbers of a text's tokens, in order."""
    known = kept("quality", "slots", lambda: Memo(_slot))
    known.trim()
    return np.array(list(map(known.__getitem__, TOKEN.findall(raw))), dtype=np.int32)


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Places and signs (SLOTS x NONZERO) of every row's index vector."""
    draw = np.random.default_rng(SEED)
    return draw.integers(0, DIM, (SLOTS, NONZERO)).astype(np.int64), draw.choice(np.array([-1, 1]), (SLOTS, NONZERO)).astype(np.int8)


def _dense(places: np.ndarray, signs: np.ndarray) -> np.ndarray:
    out = np.zeros((SLOTS, DIM), dtype=np.float32)
    for i in range(NONZERO):
        np.add.at(out, (np.arange(SLOTS), places[:, i]), signs[:, i])
    return out


class Contexts:
    """Sums of neighbours' index vectors, by row, over the texts added."""

    def __init__(self):
        self.places, self.signs = index_vectors()
        self.total = np.zeros(SLOTS * DIM, dtype=np.int64)
        self.held, self.n = [], 0

    def add(self, slots: np.ndarray) -> None:
        self.held.append(slots)
        self.n += len(slots)
        if self.n >= CHUNK:
            self.flush()

    def flush(self) -> None:
        if not self.n:
            return
        gap = np.full(REACH, -1, dtype=np.int32)
        run = np.concatenate([x for s in self.held for x in (s, gap)])
        for d in range(1, REACH + 1):
            a, b = run[:-d], run[d:]
            fine = (a >= 0) & (b >= 0)
            a, b = a[fine].astype(np.int64), b[fine].astype(np.int64)
            for of, near in ((a, b), (b, a)):
                for i in range(NONZERO):
                    at = of * DIM + self.places[near, i]
                    plus = self.signs[near, i] > 0
                    self.total += np.bincount(at[plus], minlength=SLOTS * DIM)
                    self.total -= np.bincount(at[~plus], minlength=SLOTS * DIM)
        self.held, self.n = [], 0


def word_vectors(docs: DataFrame, text: str) -> np.ndarray:
    """Context vectors (SLOTS x DIM, unit length or 0) from all texts."""
    rows = SLOTS // PARTS

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums, any_ = Contexts(), False
        for b in batches:
            for raw in b.column("_text").to_pylist():
                any_ = True
                sums.add(token_slots(raw))
        sums.flush()
        if any_:
            whole = sums.total.reshape(PARTS, rows * DIM)
            task = TaskContext.get().partitionId()
            yield pa.RecordBatch.from_arrays([pa.array(range(PARTS), pa.int32()), pa.array([task % SALTS] * PARTS, pa.int32()), pa.array([_packed(w) for w in whole], pa.binary())], ["part", "salt", "sums"])

    def add_up(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        total = sum(map(_unpacked, pdf["sums"]), np.zeros(rows * DIM, dtype=np.int64))
        return pd.DataFrame({"part": [key[0]], "sums": [_packed(total)]})

    seen = docs.select(utf8(text).alias("_text")).mapInArrow(gather, "part int, salt int, sums binary")
    some = seen.groupBy("part", "salt").applyInPandas(add_up, "part int, sums binary")
    got = some.groupBy("part").applyInPandas(add_up, "part int, sums binary").collect()  # PARTS rows, 4 MB at most
    out = np.zeros((PARTS, rows * DIM), dtype=np.float64)
    for r in got:
        out[r.part] = _unpacked(r.sums)
    out = out.reshape(SLOTS, DIM)
    size = np.linalg.norm(out, axis=1, keepdims=True)
    return (out / np.where(size > 0, size, 1)).astype(np.float32)


def _packed(sums: np.ndarray) -> bytes:
    return zlib.compress(sums.astype("<i8").tobytes(), 1)


def _unpacked(raw: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(raw), "<i8")


def pooled(raw: bytes, words: np.ndarray, index: np.ndarray) -> np.ndarray:
    """Features of one text: 2 * DIM pooled values, then ratios."""
    slots = token_slots(raw)
    n = len(slots)
    if n == 0:
        return np.zeros(2 * DIM + 4, dtype=np.float32)
    times = np.bincount(slots, minlength=SLOTS)
    own = np.flatnonzero(times)
    times = times[own]
    weight = (times / n).astype(np.float32)
    ratios = [np.log1p(n) / 10, len(own) / n, float((slots[1:] == slots[:-1]).mean()) if n > 1 else 0.0, (times.max() / n)]
    return np.concatenate([weight @ words[own], weight @ index[own] * 4, np.array(ratios, dtype=np.float32)])


class Network:
    """Two layers; ``score`` is a calibrated probability of label 1."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.mean_label = float(y.mean()) if len(y) else 0.5
        self.w = None
        if len(np.unique(y)) < 2 or len(y) < 10:
            return
        draw = np.random.default_rng(SEED)
        self.mu, self.sd = x.mean(0), x.std(0) + 1e-3
        x = (x - self.mu) / self.sd
        order = draw.permutation(len(x))
        aside, learn = order[: len(x) // 5], order[len(x) // 5 :]
        self.w = [draw.normal(0, x.shape[1] ** -0.5, (x.shape[1], HIDDEN)), np.zeros(HIDDEN), draw.normal(0, HIDDEN**-0.5, HIDDEN), np.zeros(1)]
        first, second, step = [np.zeros_like(p) for p in self.w], [np.zeros_like(p) for p in self.w], 0
        for _ in range(EPOCHS):
            draw.shuffle(learn)
            for at in range(0, len(learn), 64):
                own = learn[at : at + 64]
                step += 1
                for p, g, m, v in zip(self.w, self._gradient(x[own], y[own]), first, second, strict=True):
                    m += 0.1 * (g - m)
                    v += 0.001 * (g * g - v)
                    p -= 0.003 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        # the temperature of least log loss on what was set aside
        logits, heats = self._logit(x[aside])[0], np.exp(np.linspace(-2, 3, 101))
        losses = [np.mean(np.logaddexp(0, np.where(y[aside] > 0, -1, 1) * logits / t)) for t in heats]
        self.heat = float(heats[int(np.argmin(losses))]) if len(np.unique(y[aside])) > 1 else 1.0

    def _logit(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        hidden = np.tanh(x @ self.w[0] + self.w[1])
        return hidden @ self.w[2] + self.w[3][0], hidden

    def _gradient(self, x: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
        logit, hidden = self._logit(x)
        d = (1 / (1 + np.exp(-np.clip(logit, -30, 30))) - y) / len(y)
        back = np.outer(d, self.w[2]) * (1 - hidden**2)
        return [x.T @ back + 1e-4 * self.w[0], back.sum(0), hidden.T @ d + 1e-4 * self.w[2], np.array([d.sum()])]

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.w is None:
            return np.full(len(x), self.mean_label)
        logit = self._logit((x - self.mu) / self.sd)[0] / self.heat
        return 1 / (1 + np.exp(-np.clip(logit, -60, 60)))


class Model:
    def __init__(self, words: np.ndarray, network: Network | None):
        self.words, self.network = words, network
        self.index = _dense(*index_vectors()) / NONZERO**0.5

    def features(self, raws: list[bytes]) -> np.ndarray:
        return np.stack([pooled(x, self.words, self.index) for x in raws]) if raws else np.zeros((0, 2 * DIM + 4), np.float32)


def fit(docs: DataFrame, labels: DataFrame, id: str = "doc_id", text: str = "text", label: str = "quality", max_labelled: int = MAX_LABELLED) -> Model:
    """Learns word vectors from all of ``docs``, and the network from the labelled among them (``labels``: id, label)."""
    model = Model(word_vectors(docs, text), None)
    known = labels.filter(F.col(id).isNotNull() & F.col(label).isin(0, 1)).select(F.col(id).alias("_id"), F.col(label).cast("double").alias("_y"))
    # ids alone are shuffled to draw the sample; its rows, at most max_labelled, then meet the texts where they lie
    there = known.join(docs.select(F.col(id).alias("_id")), "_id", "left_semi")
    few = there.orderBy(F.xxhash64("_id", F.lit(SEED)), "_id", "_y").limit(max_labelled)
    given = docs.select(F.col(id).alias("_id"), utf8(text).alias("_text")).join(F.broadcast(few), "_id")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = shared.value.features(b.column("_text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("_h"), b.column("_y"), pa.array(list(x), pa.list_(pa.float32()))], ["_h", "_y", "x"])

    rows = given.withColumn("_h", F.xxhash64("_id", "_text")).select("_h", "_text", "_y").mapInArrow(run, "_h long, _y double, x array<float>")
    rows = rows.orderBy("_h", "_y").limit(max_labelled).toPandas()
    rows = rows.sort_values(["_h", "_y"])
    model.network = Network(np.stack(rows["x"].to_list()).astype(np.float64) if len(rows) else np.zeros((0, 2 * DIM + 4)), rows["_y"].to_numpy())
    return model


def scores(docs: DataFrame, model: Model, text: str = "text"):
    """Column of scores of ``text``."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        m = shared.value
        for batch in texts:
            yield pd.Series(m.network.score(m.features([bytes(x) for x in batch])), dtype="float64")

    run.__annotations__ = {"texts": Iterator[pd.Series], "return": Iterator[pd.Series]}
    return F.pandas_udf(run, "double")(utf8(text))


def held_out(id: str = "doc_id"):
    """Rows that teach no label: crc32 of the id as text is divisible by 5; null ids too."""
    return F.coalesce(F.crc32(F.col(id).cast("string").cast("binary")) % 5 == 0, F.lit(True))
