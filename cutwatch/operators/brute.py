"""Smallest conductance over all vertex subsets of a tiny graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def subset_conductance(edges: DataFrame, max_vertices: int = 16) -> DataFrame:
    """(mask, n_vertices, phi) of every proper subset that edges start in; bit i stands for the i-th vertex id."""
    e = edges.select("src", "dst").distinct()
    ids = e.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    if (n := ids.count()) > max_vertices:
        raise ValueError(f"{n} vertices: subsets are listed for {max_vertices} at most")
    numbered = ids.withColumn("bit", F.row_number().over(W.orderBy("v")) - 1)
    bits = e.join(F.broadcast(numbered.toDF("src", "s")), "src").join(F.broadcast(numbered.toDF("dst", "d")), "dst").select("s", "d")
    masks = edges.sparkSession.range(1, max((1 << n) - 1, 1)).withColumnRenamed("id", "mask")
    met = masks.join(F.broadcast(bits), F.expr("(shiftright(mask, s) & 1) = 1"))
    out = F.sum(F.expr("case when (shiftright(mask, d) & 1) = 0 then 1 else 0 end"))
    return met.groupBy("mask").agg((out / F.count(F.lit(1))).alias("phi")).select("mask", F.bit_count("mask").alias("n_vertices"), "phi")


def graph_conductance(edges: DataFrame, max_vertices: int = 16) -> DataFrame:
    """(phi, mask, n_vertices): the minimum, ties to the smallest mask."""
    each = subset_conductance(edges, max_vertices)
    return each.agg(F.min(F.struct("phi", "mask", "n_vertices")).alias("b")).select("b.phi", "b.mask", "b.n_vertices")
