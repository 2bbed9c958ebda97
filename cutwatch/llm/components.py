"""Connected components of a table of links, by joins alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutwatch.sources.scratch import Scratch


def components(links: DataFrame, scratch: Scratch, name: str = "cc") -> DataFrame:
    """(node, component): component is the smallest node reachable. ``links`` has columns a, b (any order, repeats
    and loops allowed, nulls ignored); nodes without a link to another are not listed.

    Each round points every node of an edge at the least node its neighbourhood knows (first the larger neighbours,
    then the smaller), so trees halve in height; only tables cross rounds, none is collected. Minima combine before
    their shuffle, and are written before the edges meet them again: that join then deals out both of its sides, so
    Spark may split the edges of a hub over tasks.
    """
    edges = links.filter("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    edges = scratch.save(edges, f"{name}-0")
    turn, before = 0, _sum(edges)
    while True:
        # larger neighbours of a node follow the node's least neighbour
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = scratch.save(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m")), f"{name}-least")
        wide = both.filter("v > u").join(least.hint("merge"), "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        wide = scratch.save(wide.union(least.filter("m < u").select("u", F.col("m").alias("v"))), f"{name}-wide")
        # then its smaller neighbours, and itself, follow the least of them
        small = scratch.save(wide.groupBy("u").agg(F.min("v").alias("m")), f"{name}-small")
        narrow = wide.join(small.hint("merge"), "u").filter("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = scratch.save(narrow.union(small.select("u", F.col("m").alias("v"))).distinct(), f"{name}-{turn + 1}")
        scratch.drop(f"{name}-{turn}")
        turn, was, before = turn + 1, before, _sum(edges)
        if was == before:
            break
    found = edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return found.union(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def _sum(edges: DataFrame) -> tuple:
    """Count and hash sums of a table of edges: equal for equal tables."""
    h = lambda seed: F.sum(F.xxhash64("u", "v", F.lit(seed)).cast("decimal(20,0)"))
    return tuple(edges.agg(F.count(F.lit(1)), h(1), h(2)).first())
