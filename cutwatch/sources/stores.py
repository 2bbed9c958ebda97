"""Precomputed filters of a graph: one row per vertex, or one row per set bit."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cutwatch.functions import filters
from cutwatch.functions.hashing import pair_id, slots
from cutwatch.operators.graph import degrees
from cutwatch.operators.snapshot import bits_of, long_store  # noqa: F401



def build_vertex_store(edges: DataFrame, m: int, n_hashes: int = 3, seed: int = 42, loops: bool = True) -> DataFrame:
    """(v, in_f, out_f, in_deg, out_deg, loop, meta): a sparse in- and out-filter of each vertex; empty ones are empty.
    ``loop`` is 1 for a vertex with an edge to itself; ``loops=False`` keeps such edges out of the filters, as the
    estimators want them, while the degrees count them."""
    near = edges if loops else edges.filter("src <> dst")
    end = lambda v, e, o: near.select(F.col(v).alias("v"), F.lit(o).alias("o"), slots(e, m, n_hashes, seed).alias("s"))
    side = lambda c, n: F.sort_array(F.array_distinct(F.flatten(F.collect_list(F.when(c, F.col("s")))))).alias(n)
    # a row an edge is dealt out, not one a slot
    by = end("src", "dst", True).union(end("dst", "src", False)).groupBy("v").agg(side(~F.col("o"), "in_f"), side(F.col("o"), "out_f"))
    own = edges.filter("src = dst").select(F.col("src").alias("v"), F.lit(1).alias("loop")).distinct()
    meta = F.struct(F.lit(m).alias("m"), F.lit(n_hashes).alias("n_hashes"), F.lit(seed).alias("seed"), F.lit("affine").alias("family"))
    none = F.array().cast("array<int>")
    filled = degrees(edges).join(by, "v", "left").join(own, "v", "left")
    return filled.select("v", F.coalesce("in_f", none).alias("in_f"), F.coalesce("out_f", none).alias("out_f"), "in_deg", "out_deg", F.coalesce("loop", F.lit(0)).alias("loop"), meta.alias("meta"))


def edge_counters(edges: DataFrame, m: int, n_hashes: int = 3, seed: int = 42, counter_bits: int = 2) -> DataFrame:
    """(v, dir, slot, cnt): counting filters over paired edge ids, long form."""
    e = edges.select("src", "dst", pair_id("src", "dst").alias("e"))
    ends = e.select(F.col("src").alias("v"), F.lit("out").alias("dir"), "e").union(e.select(F.col("dst").alias("v"), F.lit("in").alias("dir"), "e"))
    return filters.counting_build(ends, ["v", "dir"], "e", m, n_hashes, seed, counter_bits)


def build_edge_store(edges: DataFrame, m: int, n_hashes: int = 3, seed: int = 42, counter_bits: int = 2) -> DataFrame:
    """(v, in_cf, out_cf, in_deg, out_deg, meta): maps slot -> count."""
    long_ = edge_counters(edges, m, n_hashes, seed, counter_bits)
    pairs = lambda d: F.map_from_entries(F.array_sort(F.collect_list(F.when(F.col("dir") == d, F.struct("slot", "cnt"))))).alias(f"{d}_cf")
    by = long_.groupBy("v").agg(pairs("in"), pairs("out"))
    meta = F.struct(F.lit(m).alias("m"), F.lit(n_hashes).alias("n_hashes"), F.lit(seed).alias("seed"), F.lit("affine").alias("family"))
    return by.join(degrees(edges), "v").select("v", "in_cf", "out_cf", "in_deg", "out_deg", meta.alias("meta"))


def vertex_parts(edges: DataFrame, m: int, n_hashes: int = 3, seed: int = 42, counter_bits: int = 2) -> DataFrame:
    """(user, slot, inner, into, outof): counters of every vertex's own triple, its self-loop being inside. Long form of
    the edge store, the one that the window fold joins."""
    loop = F.col("src") == F.col("dst")
    e = edges.select("src", "dst", loop.alias("loop"), F.explode(slots(pair_id("src", "dst"), m, n_hashes, seed)).alias("slot"))
    out = e.select(F.col("src").alias("user"), "slot", F.col("loop").cast("int").alias("inner"), F.lit(0).alias("into"), (~F.col("loop")).cast("int").alias("outof"))
    into = e.filter(~F.col("loop")).select(F.col("dst").alias("user"), "slot", F.lit(0).alias("inner"), F.lit(1).alias("into"), F.lit(0).alias("outof"))
    each = lambda p: F.least(F.sum(p), F.lit(filters.cap(counter_bits))).cast("int").alias(p)
    return out.union(into).groupBy("user", "slot").agg(each("inner"), each("into"), each("outof"))


def edge_lists(edges: DataFrame) -> DataFrame:
    """(user, out_ids, in_ids): the paired ids of a vertex's edges, loops in both; what the window fold is fed with."""
    e = edges.select("src", "dst", pair_id("src", "dst").alias("e"))
    ends = e.select(F.col("src").alias("user"), F.lit(True).alias("o"), "e").union(e.select(F.col("dst").alias("user"), F.lit(False).alias("o"), "e"))
    side = lambda c, n: F.array_sort(F.collect_list(F.when(c, F.col("e")))).alias(n)
    return ends.groupBy("user").agg(side(F.col("o"), "out_ids"), side(~F.col("o"), "in_ids"))


def neighbour_lists(edges: DataFrame) -> DataFrame:
    """(user, out_ids, in_ids): neighbours' own ids."""
    ends = edges.select(F.col("src").alias("user"), F.lit(True).alias("o"), F.col("dst").alias("e")).union(edges.select(F.col("dst").alias("user"), F.lit(False).alias("o"), F.col("src").alias("e")))
    side = lambda c, n: F.array_sort(F.collect_list(F.when(c, F.col("e")))).alias(n)
    return ends.groupBy("user").agg(side(F.col("o"), "out_ids"), side(~F.col("o"), "in_ids"))


def explode_store(edges: DataFrame, m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(v, dir, slot): long form, the one to join."""
    return long_store(edges, m, n_hashes, seed).withColumnRenamed("u", "v")


def write(store: DataFrame, path: str, buckets: int | None = None, table: str | None = None) -> None:
    """Writes a store as Parquet; with ``buckets`` and ``table``, bucketed and sorted by vertex, so that later joins
    on the vertex need no shuffle of the store."""
    if buckets:
        store.write.mode("overwrite").option("path", path).bucketBy(buckets, "v").sortBy("v").saveAsTable(table)
    else:
        store.write.mode("overwrite").parquet(path)


def read(spark: SparkSession, path: str, **expected) -> DataFrame:
    """Reads a store and refuses one whose m, n_hashes, seed or family differ from ``expected``."""
    store = spark.read.parquet(path)
    got = store.select("meta.*").first()
    for key, want in expected.items():
        if got is not None and got[key] != want:
            raise ValueError(f"the store at {path} has {key}={got[key]}, not {want}")
    return store


