"""Line deduplication over overlapping windows of consecutive lines.

A window is ``width`` consecutive lines that hold a word, each stripped of the six blanks; blank lines between them
belong to it. Its 128-bit hash finds windows that occur more than once anywhere. The first occurrence, by id and then
by place, stays; the lines of every later one are covered, overlapping covers merge, and covered lines go. A removed
line always has an equal, earlier line, so no content is lost everywhere.

The hashes meet in an aggregate that combines before its shuffle, then a join whose hot hashes Spark may split; a
document's covers are at most as many as its lines.

Nulls: a null text stays null, with 0 lines; a null id sorts first. Rows equal in id and text are one document and
stay equal. Texts of fewer than ``width`` lines stay. Empty tables give empty results. Other columns stay as they are,
whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutwatch.llm.words import fresh
from cutwatch.sources.scratch import Scratch

_SEPARATORS = b" \t\n\x0b\x0c\r"
SIDE = 1 << 64


def windows(raw: bytes, width: int) -> Iterator[tuple[int, int, int, int]]:
    """(hash, hash, first line, last line) of every window of one text; lines count from 0, blank ones too."""
    held = [(i, x) for i, line in enumerate(raw.split(b"\n")) if (x := line.strip(_SEPARATORS))]
    for first in range(len(held) - width + 1):
        own = held[first : first + width]
        high, low = divmod(xxhash.xxh3_128_intdigest(b"\n".join(x for _, x in own)), SIDE)
        yield high - SIDE // 2, low - SIDE // 2, own[0][0], own[-1][0]


def _windows_of(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [(r, *w) for r, raw in enumerate(b.column("_text").to_pylist()) for w in windows(raw, width)]
            at = pa.array([r[0] for r in rows], pa.int64())
            own = [b.column(c).take(at) for c in ("_id", "_r1", "_r2")]
            yield pa.RecordBatch.from_arrays(own + [pa.array([r[i] for r in rows], pa.int64()) for i in range(1, 5)], ["_id", "_r1", "_r2", "k1", "k2", "first", "last"])

    return run


def _cut(texts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.DataFrame]:
    for text, covers in texts:
        out = []
        for t, spans in zip(text, covers, strict=True):
            if t is None or spans is None:
                out.append((None, 0))
                continue
            lines, kept, at = t.split("\n"), [], 0
            for s in sorted(spans, key=lambda x: x["first"]):
                kept += lines[at : max(at, s["first"])]
                at = max(at, s["last"] + 1)
            kept += lines[at:]
            out.append(("\n".join(kept), len(lines) - len(kept)))
        yield pd.DataFrame(out, columns=["text", "n"])


def dedup_lines(docs: DataFrame, id: str = "doc_id", text: str = "text", width: int = 3, removed: str | None = None) -> DataFrame:
    """``docs`` without the lines of later occurrences of repeated windows; ``removed`` names a column to add with
    the number of lines that went."""
    scratch = Scratch(docs.sparkSession, "lines")
    r1, r2 = F.xxhash64(id, text), F.xxhash64(text, F.lit(7), id)
    given = docs.filter(F.col(text).isNotNull()).select(F.col(id).alias("_id"), r1.alias("_r1"), r2.alias("_r2"), F.col(text).cast("binary").alias("_text"))
    kind = given.schema["_id"].dataType.simpleString()
    found = given.mapInArrow(_windows_of(width), f"_id {kind}, _r1 long, _r2 long, k1 long, k2 long, first long, last long")
    found = scratch.save(found, "windows")

    place = F.struct("_id", "_r1", "_r2", "first")
    earliest = found.groupBy("k1", "k2").agg(F.min(place).alias("at"), F.max(place).alias("end")).filter("at <> end").select("k1", "k2", "at")
    later = found.join(earliest.hint("merge"), ["k1", "k2"]).filter(place != F.col("at")).select("_r1", "_r2", "first", "last").distinct()
    covers = later.groupBy("_r1", "_r2").agg(F.collect_list(F.struct("first", "last")).alias("_covers"))
    covers = scratch.save(covers, "covers")

    # covers grow with the documents: always a sorted join, never a broadcast of what happens to be small
    own = fresh(docs, "_r1", "_r2", "_covers", "_cut")
    joined = docs.withColumns({own[0]: r1, own[1]: r2}).join(covers.toDF(*own[:3]).hint("merge"), own[:2], "left")
    touched = F.when(F.col(own[2]).isNotNull(), F.col(text))
    cut = joined.withColumn(own[3], F.pandas_udf(_cut, "text string, n long")(touched, own[2]))
    shown = {c: F.col(f"`{c}`") for c in docs.columns} | {text: F.coalesce(f"{own[3]}.text", F.col(text)).alias(text)}
    extra = [F.coalesce(f"{own[3]}.n", F.lit(0)).cast("long").alias(removed)] if removed else []
    return cut.select(*shown.values(), *extra)
