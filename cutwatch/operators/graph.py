"""Operations on edge tables (src, dst)."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cutwatch.sources.scratch import Scratch


def normalise(edges: DataFrame, self_loops: str = "internal") -> DataFrame:
    """Distinct edges without nulls; ``self_loops='drop'`` takes loops out."""
    fine = edges.filter(F.col("src").isNotNull() & F.col("dst").isNotNull()).select("src", "dst").distinct()
    return fine.filter("src <> dst") if self_loops == "drop" else fine


def symmetrise(edges: DataFrame) -> DataFrame:
    """The undirected graph: every edge in both directions, once."""
    return edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    """(v, out_deg, in_deg) of every end of an edge, in one aggregate over both ends."""
    end = F.explode(F.array(F.struct(F.col("src").alias("v"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("v"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("e")
    return edges.select(end).groupBy(F.col("e.v").alias("v")).agg(F.sum("e.o").alias("out_deg"), F.sum("e.i").alias("in_deg"))


def induced(edges: DataFrame, members: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, src, dst): edges with both ends in a community."""
    at_src = members.select(*by, F.col("user").alias("src")).distinct().join(edges, "src")
    return at_src.join(members.select(*by, F.col("user").alias("dst")).distinct(), [*by, "dst"], "left_semi").select(*by, "src", "dst")


def _reach(edges: DataFrame, start: DataFrame, scratch: Scratch, name: str, max_hops: int) -> DataFrame:
    seen = frontier = scratch.save(start, f"{name}-0")
    for hop in range(1, max_hops + 1):
        step = frontier.join(edges, frontier.v == edges.src).select(F.col("dst").alias("v")).distinct()
        frontier = scratch.save(step.join(seen, "v", "left_anti"), f"{name}-{hop}")
        if frontier.isEmpty():
            return seen
        seen = scratch.save(seen.union(frontier), f"{name}-seen-{hop}")
    raise RuntimeError(f"not all vertices were reached in {max_hops} hops")


def largest_scc(edges: DataFrame, max_hops: int = 64) -> DataFrame:
    """(v): vertices of the strongly connected component of the vertex with the largest product of degrees, ties to
    the smaller id; the giant component where there is one. Frontiers are joined hop by hop, forwards and backwards;
    each hop's table is kept in the shared folder."""
    scratch = Scratch(edges.sparkSession, "scc")
    edges = scratch.save(normalise(edges, "drop"), "edges")
    pivot = degrees(edges).orderBy(F.desc(F.col("out_deg") * F.col("in_deg")), "v").limit(1).select("v")
    forward = _reach(edges, pivot, scratch, "out", max_hops)
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return forward.join(_reach(back, pivot, scratch, "in", max_hops), "v", "left_semi")


def restrict(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges with both ends among ``vertices`` (v)."""
    return edges.join(vertices.withColumnRenamed("v", "src"), "src", "left_semi").join(vertices.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst")
