"""Near-duplicates by min-max hashing.

A text's set holds the 64-bit hashes of its distinct w-word shingles (ASCII-lower-cased). Every hash function is
evaluated once per shingle and yields two signature values, its minimum and its maximum over the set: half the
evaluations of plain minhash for the same number of values. Both agree between two sets with probability equal to
their similarity, so bands over values of both kinds keep an unbiased estimate. Values are banded; texts that share
a band are candidates, and every candidate pair is confirmed on the full sets.

Scale: equal sets are folded to one representative first, by digest. A bucket's pairs are not spread out: each member
is compared with the bucket's centre, the member that meets most others over its own buckets, and the links found are
closed to components. What may be left are links across the components of a bucket. Buckets of up to ``SMALL`` members
list those pairs. Documents chained by larger buckets form a cloud, whose pairs are never listed: a bound on the
overlap leaves few documents, and these meet in blocks of bounded size, whole sets against whole sets inside a task,
which returns links alone. With the default 40 bands of 5 values, a pair of similarity 0.8 shares no bucket with
probability 1.2e-7.

Nulls: a null text has an empty set and no links; a row with a null id keeps a null component and is kept. Repeated
ids belong to one component; repeated rows return as often as they occur. Empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.llm.components import components
from cutwatch.llm.memo import Memo, kept
from cutwatch.llm.words import LOWER, fresh, utf8
from cutwatch.sources.scratch import Scratch

BANDS, ROWS, SEED = 40, 5, 20240607
#: A pair whose 200 one-byte values agree on less than this share cannot plausibly reach 0.8: six deviations below.
SLACK = 0.17
#: Members up to which a bucket's pairs are simply listed; documents up to which a shingle is rare in a cloud.
SMALL, RARE = 48, 16
#: Documents and shingles of a block, about; shingles that are compared at once.
BLOCK, BLOCK_ITEMS, WIDTH = 256, 500_000, 4096

def shingles(raw: bytes, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of ``width`` words; of the whole sequence if it is shorter."""
    words = raw.translate(LOWER).split()
    if not words:
        return np.empty(0, dtype=np.uint64)
    known = kept("near", "words", lambda: Memo(xxhash.xxh3_64_intdigest))
    known.trim()
    hashes = np.array([known[w] for w in words], dtype=np.uint64)
    span = min(width, len(hashes))
    with np.errstate(over="ignore"):
        mixed = np.full(len(hashes) - span + 1, span, dtype=np.uint64)
        for i in range(span):
            mixed = (mixed ^ hashes[i : len(hashes) - span + 1 + i]) * np.uint64(0x9E3779B97F4A7C15)
            mixed ^= mixed >> np.uint64(29)
    return np.unique(mixed)


class Signer:
    """Min-max signature of a set: ``bands * rows / 2`` hash functions."""

    def __init__(self, bands: int, rows: int, seed: int):
        draw = random.Random(seed)
        n = (bands * rows + 1) // 2
        self.mask = np.array([draw.getrandbits(64) for _ in range(n)], dtype=np.uint64)
        self.odd = np.array([draw.getrandbits(64) | 1 for _ in range(n)], dtype=np.uint64)
        self.bands, self.rows = bands, rows
        # minima and maxima take turns; a function's two are as far apart as can be, so in different bands
        order = draw.sample(range(n), n)
        self.deal = np.array([x for k in range(n) for x in (order[k], n + order[(k + n // 2) % n])][: bands * rows])

    def __call__(self, items: np.ndarray) -> np.ndarray:
        low = np.full(len(self.odd), np.iinfo(np.uint64).max, dtype=np.uint64)
        high = np.zeros(len(self.odd), dtype=np.uint64)
        for at in range(0, len(items), 512):
            values = (items[at : at + 512, None] ^ self.mask) * self.odd
            low, high = np.minimum(low, values.min(axis=0)), np.maximum(high, values.max(axis=0))
        return np.concatenate([low, high])[self.deal]

    def band_keys(self, signature: np.ndarray) -> list[int]:
        grid = signature.reshape(self.bands, self.rows)
        return [xxhash.xxh3_64_intdigest(row.tobytes(), seed=b) - (1 << 63) for b, row in enumerate(grid)]


def signatures(docs: DataFrame, id: str, text: str, width: int, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(id, n, digest, bands, sig): set size, digest of the set, band keys, one byte of each signature value."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sign = Signer(bands, rows, SEED)
        for b in batches:
            ns, digests, keys, sigs = [], [], [], []
            for raw in b.column(1).to_pylist():
                items = shingles(raw, width)
                ns.append(len(items))
                if len(items):
                    s = sign(items)
                    digests.append(hashlib.blake2b(items.tobytes(), digest_size=16).digest())
                    keys.append(sign.band_keys(s))
                    sigs.append((s >> np.uint64(24)).astype(np.uint8).tobytes())
                else:
                    digests.append(None), keys.append(None), sigs.append(None)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ns, pa.int64()), pa.array(digests, pa.binary()), pa.array(keys, pa.list_(pa.int64())), pa.array(sigs, pa.binary())], ["_id", "n", "digest", "bands", "sig"])

    given = docs.select(F.col(id).alias("_id"), utf8(text).alias("_text"))
    return given.mapInArrow(run, f"_id {given.schema['_id'].dataType.simpleString()}, n long, digest binary, bands array<long>, sig binary")


def _fits(x: Column, y: Column, percent: int) -> Column:
    """Sets of these sizes can reach the similarity."""
    return F.least(x, y) * 100 >= F.greatest(x, y) * percent


def _agree(a: Column, b: Column, percent: int) -> Column:
    """Whether two sets' signatures make the similarity plausible."""
    least = percent / 100 - SLACK

    def run(xs, ys):
        import pandas as pd

        return pd.Series([np.count_nonzero(np.frombuffer(x, np.uint8) == np.frombuffer(y, np.uint8)) >= least * len(x) for x, y in zip(xs, ys, strict=True)], dtype=bool)

    return F.pandas_udf(run, "boolean")(a, b)


def _confirm(a: Column, b: Column, percent: int) -> Column:
    """Whether two full sets are similar enough, exactly."""

    def run(xs, ys):
        import pandas as pd

        out = []
        for x, y in zip(xs, ys, strict=True):
            x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
            both = len(np.intersect1d(x, y, assume_unique=True))
            out.append(100 * both >= percent * (len(x) + len(y) - both))
        return pd.Series(out, dtype=bool)

    return F.pandas_udf(run, "boolean")(a, b)


def _sets(docs: DataFrame, nodes: DataFrame, id: str, text: str, width: int) -> DataFrame:
    """(_id, items) of the documents that are ``nodes`` (_id): their full sets. The only step that shuffles texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([shingles(x, width).tobytes() for x in b.column(1).to_pylist()], pa.binary())], ["_id", "items"])

    given = docs.select(F.col(id).alias("_id"), utf8(text).alias("_text")).join(nodes.hint("merge"), "_id", "left_semi")
    return given.mapInArrow(run, f"_id {given.schema['_id'].dataType.simpleString()}, items binary")


def links(reps: DataFrame, sets, scratch: Scratch, percent: int) -> DataFrame:
    """Confirmed links (a, b) among representatives ``reps`` (rep, n, bands, sig), enough of them to connect all
    that are similar and share a bucket. ``sets`` maps a table of ids to their full sets."""
    members = reps.select("rep", "n", F.explode("bands").alias("key"))
    buckets = members.groupBy("key").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    shared = scratch.save(members.join(buckets.hint("merge"), "key"), "members")
    # a document that meets many others is near the middle of its group: the centre of its buckets
    degree = shared.groupBy("rep").agg(F.sum("size").alias("degree"))
    ranked = shared.join(degree.hint("merge"), "rep")
    best = F.max(F.struct("degree", F.col("rep").alias("centre"), F.col("n").alias("centre_n"))).alias("c")
    centres = ranked.groupBy("key").agg(best).select("key", "c.centre", "c.centre_n")
    shared = scratch.save(shared.drop("size").join(centres.hint("merge"), "key"), "shared")
    wanted = scratch.save(shared.select("rep").distinct(), "wanted")
    sigs = scratch.save(reps.select("rep", "sig").join(wanted.hint("merge"), "rep", "left_semi"), "sigs")
    full = scratch.save(sets(wanted.withColumnRenamed("rep", "_id")), "sets")

    def confirmed(pairs: DataFrame, name: str) -> DataFrame:
        # the joins' sides grow with the documents, so each is sorted, whatever its size
        near = pairs.join(sigs.toDF("a", "sa").hint("merge"), "a").join(sigs.toDF("b", "sb").hint("merge"), "b")
        near = scratch.save(near.filter(_agree(F.col("sa"), F.col("sb"), percent)).select("a", "b"), f"{name}-near")
        met = near.join(full.toDF("a", "xa").hint("merge"), "a").join(full.toDF("b", "xb").hint("merge"), "b")
        return scratch.save(met.filter(_confirm(F.col("xa"), F.col("xb"), percent)).select("a", "b"), f"{name}-links")

    stars = shared.filter("rep <> centre").filter(_fits(F.col("n"), F.col("centre_n"), percent))
    first = confirmed(stars.select(F.least("rep", "centre").alias("a"), F.greatest("rep", "centre").alias("b")).distinct(), "star")

    # what is left: pairs in one bucket whose ends the stars have not connected
    known = components(first, scratch, "stars")
    placed = shared.select("key", "centre", "rep", "n").join(known.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    mixed = placed.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("size")).filter("lo <> hi and size > 2").select("key", "size")
    rest = scratch.save(placed.join(mixed.hint("merge"), "key"), "rest")
    large, few = rest.filter(F.col("size") > SMALL), rest.filter(F.col("size") <= SMALL).select("key", "rep", "n", "component")
    few, more = few.withColumn("cloud", F.lit(None).cast(rest.schema["rep"].dataType)), []
    if not large.isEmpty():
        docs, common = _reach(large, first, full, scratch, percent)
        few = few.drop("cloud").join(docs.select("rep", "cloud").hint("merge"), "rep", "left")
        more = [common]
        first = first.union(scratch.save(_blocks(docs.filter("hard"), full, sigs, percent), "block-links"))
    x, y = few.alias("x"), few.alias("y")
    apart = F.coalesce(F.col("x.cloud") != F.col("y.cloud"), F.lit(True))
    across = x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.rep") < F.col("y.rep")) & (F.col("x.component") != F.col("y.component")) & _fits(F.col("x.n"), F.col("y.n"), percent) & apart)
    across = across.select(F.col("x.rep").alias("a"), F.col("y.rep").alias("b"))
    for pairs in more:
        across = across.union(pairs)
    return first.union(confirmed(across.distinct(), "rest"))


def _reach(rest: DataFrame, first: DataFrame, full: DataFrame, scratch: Scratch, percent: int) -> tuple[DataFrame, DataFrame]:
    """What bounds the overlap of documents in large buckets, so that their pairs need not be listed.

    A cloud is a set of documents chained by buckets of more than ``SMALL`` members. The shingles that a document does
    not share with the cloud's centre are listed; those in at most ``RARE`` documents of the cloud are rare. Two
    documents of a cloud overlap in at most min(f, f) shingles, f being a document's shingles that are not rare, plus
    the rare ones they share. Returns (rep, n, component, cloud, f, hard), hard being those whose shingles that are
    not rare could do for a link, and the pairs (a, b) not both hard that share rare shingles and may be similar.
    """
    chained = components(rest.select(F.col("rep").alias("a"), F.col("centre").alias("b")), scratch, "clouds")
    docs = rest.select("rep", "n", "component").distinct().join(chained.select(F.col("node").alias("rep"), F.col("component").alias("cloud")), "rep")
    links_of = first.select(F.explode(F.array("a", "b")).alias("rep")).groupBy("rep").agg(F.count(F.lit(1)).alias("links"))
    docs = docs.join(links_of, "rep", "left")
    docs = scratch.save(docs.withColumn("links", F.coalesce("links", F.lit(0))), "clouds")
    centres = docs.groupBy("cloud").agg(F.max(F.struct("links", "rep")).alias("c")).select("cloud", F.col("c.rep").alias("centre"))
    core = centres.join(full.toDF("centre", "core"), "centre").select("cloud", "core")
    both = docs.join(full.toDF("rep", "items").hint("merge"), "rep").join(core, "cloud").select("cloud", "rep", "n", "component", "items", "core")

    def beyond(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = [np.setdiff1d(np.frombuffer(x, np.uint64), np.frombuffer(c, np.uint64), assume_unique=True).view(np.int64) for x, c in zip(b.column("items").to_pylist(), b.column("core").to_pylist(), strict=True)]
            at = pa.array(np.repeat(np.arange(len(own)), [len(o) for o in own]))
            kept = [b.column(c).take(at) for c in ("cloud", "rep", "n", "component")]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(np.concatenate(own) if own else np.empty(0, np.int64), pa.int64())], ["cloud", "rep", "n", "component", "shingle"])

    kind = docs.schema["rep"].dataType.simpleString()
    listed = scratch.save(both.mapInArrow(beyond, f"cloud {kind}, rep {kind}, n long, component {kind}, shingle long"), "beyond")
    rare = listed.groupBy("cloud", "shingle").agg(F.count(F.lit(1)).alias("times")).filter(F.col("times") <= RARE)
    rare = scratch.save(listed.join(rare, ["cloud", "shingle"]), "rare")
    f = rare.groupBy("rep").agg((F.first("n") - F.count(F.lit(1))).alias("f"))
    docs = docs.select("rep", "n", "component", "cloud").join(f, "rep", "left").withColumn("f", F.coalesce("f", "n"))
    # a partner has at least percent of a document's shingles, so one with fewer that are not rare needs rare ones
    docs = scratch.save(docs.withColumn("hard", F.col("f") * 100 >= F.col("n") * percent), "reach")
    some = rare.filter("times > 1").join(docs.select("rep", "f", "hard"), "rep").select("cloud", "shingle", "rep", "n", "component", "f", "hard")
    x, y = some.alias("x"), some.alias("y")
    met = x.join(y, (F.col("x.cloud") == F.col("y.cloud")) & (F.col("x.shingle") == F.col("y.shingle")) & (F.col("x.rep") < F.col("y.rep")) & (F.col("x.component") != F.col("y.component")) & ~(F.col("x.hard") & F.col("y.hard")) & _fits(F.col("x.n"), F.col("y.n"), percent))
    need = (F.first("x.n") + F.first("y.n")) * percent
    pairs = met.groupBy(F.col("x.rep").alias("a"), F.col("y.rep").alias("b")).agg(((F.least(F.first("x.f"), F.first("y.f")) + F.count(F.lit(1))) * (100 + percent) >= need).alias("may"))
    return docs, pairs.filter("may").select("a", "b")


def _overlaps(xs: list[np.ndarray], ys: list[np.ndarray]) -> np.ndarray:
    """Common items of each of ``xs`` with each of ``ys``; only items of more than one set are compared."""
    flat = np.concatenate(xs + ys)
    _, code, times = np.unique(flat, return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(xs) + len(ys)), [len(x) for x in xs + ys])
    place = np.cumsum(times > 1) - 1
    shared = times[code] > 1
    place, owner = place[code[shared]], owner[shared]
    order = np.argsort(place, kind="stable")
    place, owner = place[order], owner[order]
    out = np.zeros((len(xs), len(ys)), dtype=np.float32)
    for low in range(0, int(place[-1]) + 1 if len(place) else 0, WIDTH):
        lo, hi = np.searchsorted(place, (low, low + WIDTH))
        grid = np.zeros((len(xs) + len(ys), WIDTH), dtype=np.float32)
        grid[owner[lo:hi], place[lo:hi] - low] = 1
        out += grid[: len(xs)] @ grid[len(xs) :].T
    return out


def _blocks(docs: DataFrame, full: DataFrame, sigs: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) across the components of each cloud of ``docs`` (rep, n, component, cloud). Documents are dealt
    to blocks by hash, and every two blocks of a cloud meet in one task, so no group grows with a cloud."""
    n_blocks = F.ceil(F.greatest(F.count(F.lit(1)) / BLOCK, F.sum("n") / BLOCK_ITEMS)).cast("int")
    dealt = docs.select("rep", "n", "component", "cloud").join(docs.groupBy("cloud").agg(n_blocks.alias("n_blocks")), "cloud")
    dealt = dealt.withColumn("block", F.pmod(F.xxhash64("rep"), F.col("n_blocks")).cast("int"))
    dealt = dealt.join(full.withColumnRenamed("_id", "rep").hint("merge"), "rep").join(sigs.hint("merge"), "rep")
    met = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)))
    met = met.select("cloud", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "rep", "n", "component", "items", "sig")
    kind, least = docs.schema["rep"].dataType.simpleString(), percent / 100 - SLACK

    def pairs(group: pa.Table) -> pa.Table:
        i, j = group.column("i")[0].as_py(), group.column("j")[0].as_py()
        block, n = group.column("block").to_numpy(), group.column("n").to_numpy()
        left, right = np.flatnonzero(block == i), np.flatnonzero(block == j)
        _, component = np.unique(np.array(group.column("component").to_pylist()), return_inverse=True)
        sig = np.frombuffer(b"".join(group.column("sig").to_pylist()), np.uint8).reshape(len(n), -1)
        may = component[left][:, None] != component[right]
        may &= np.minimum(n[left][:, None], n[right]) * 100 >= np.maximum(n[left][:, None], n[right]) * percent
        may &= (left[:, None] < right) if i == j else True
        for row, x in enumerate(left):
            own = np.flatnonzero(may[row])
            may[row, own] = (sig[right[own]] == sig[x]).sum(axis=1) >= least * sig.shape[1]
        a, b = np.flatnonzero(may.any(axis=1)), np.flatnonzero(may.any(axis=0))
        if not len(a):
            return group.slice(0, 0).select(["rep", "rep"]).rename_columns(["a", "b"])
        items = group.column("items").to_pylist()
        sets = lambda at: [np.frombuffer(items[k], np.uint64) for k in at]
        both = _overlaps(sets(left[a]), sets(right[b]))
        good = may[np.ix_(a, b)] & (both * (100 + percent) >= (n[left[a]][:, None] + n[right[b]]) * percent)
        x, y = np.nonzero(good)
        rep = group.column("rep")
        return pa.table({"a": rep.take(pa.array(left[a][x])), "b": rep.take(pa.array(right[b][y]))})

    return met.groupBy("cloud", "i", "j").applyInArrow(pairs, f"a {kind}, b {kind}")


def near_duplicates(docs: DataFrame, id: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """(id, n_shingles, component_id, kept): documents are linked where ``100 * intersection >= percent * union`` of
    their shingle sets; component_id is the smallest id reachable over links, and that document is kept."""
    scratch = Scratch(docs.sparkSession, "near")
    signed = scratch.save(signatures(docs, id, text, width), "signatures")
    filled = signed.filter("digest is not null and _id is not null")
    reps = filled.groupBy("digest").agg(F.min("_id").alias("rep"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.first("sig").alias("sig"))
    reps = scratch.save(reps, "representatives")
    found = links(reps.drop("digest"), lambda nodes: _sets(docs, nodes, id, text, width), scratch, percent)
    joined = scratch.save(components(found, scratch), "components")
    classes = reps.select("digest", "rep").join(joined.withColumnRenamed("node", "rep"), "rep", "left").select("digest", F.coalesce("component", "rep").alias("component_id"))
    out = signed.select("_id", "n", "digest").join(classes, "digest", "left")
    component = F.when(F.col("_id").isNull(), F.lit(None)).otherwise(F.coalesce("component_id", "_id"))
    out = out.select("_id", F.col("n").alias("n_shingles"), component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("_id") == F.col("component_id"), F.lit(True))).withColumnRenamed("_id", id)


def keep_one(docs: DataFrame, id: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one row of each group of near-duplicates: that of the smallest id, of the least text if rows
    share it. Rows with a null id have no links and stay."""
    found = near_duplicates(docs.select(id, text), id, text, width, percent)
    own, place = fresh(docs, "_kept", "_nth")
    chosen = found.filter(F.col("kept") & F.col(id).isNotNull()).select(F.col(id).alias(own)).distinct()
    nth = F.row_number().over(W.partitionBy(own).orderBy(text))
    one = docs.join(chosen, F.col(id) == F.col(own)).withColumn(place, nth).filter(F.col(place) == 1)
    return one.select(*(F.col(f"`{c}`") for c in docs.columns)).union(docs.filter(F.col(id).isNull()))
