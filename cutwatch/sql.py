"""The methods from SQL: views of a graph, its communities and their conductance, and the functions behind them.

Nulls: ``cut_slots`` and ``cut_pair`` of a null are null, ``cut_slot_rows`` of a null gives no row, ``cut_filter_or``
passes over null filters and is null for a group without any.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cutwatch.functions.hashing import PRIME, constants
from cutwatch.operators import graph, snapshot, triples, windows
from cutwatch.sources import tables as t

TW = ["topic", "window_end"]


class SlotRows:
    """Table function: one row for each distinct slot of an id in a filter of ``m``."""

    def eval(self, id: int, m: int) -> Iterator[tuple[int]]:
        if id is not None and m is not None:
            for slot in triples.Shape(m).slots(np.array([id])):
                yield (int(slot),)


def filter_or(f: str | Column) -> Column:
    """Aggregate: union of packed one-bit filters of equal shape."""

    def merge(parts: pd.Series) -> bytes:
        own = [np.frombuffer(x, np.uint8) for x in parts if x is not None]
        return np.bitwise_or.reduce(own).tobytes() if own else None

    merge.__annotations__ = {"parts": pd.Series, "return": bytes}
    return F.pandas_udf(merge, "binary")(f)


def _slots_text(n_hashes: int = 3) -> str:
    a1, b1, a2, b2 = constants()
    h1, h2 = f"((id % {PRIME} * {a1} + {b1}) % {PRIME}) % m", f"((id % {PRIME} * {a2} + {b2}) % {PRIME}) % m"
    one = [f"cast(({h1} + {i} * if({h2} = 0, 1, {h2})) % m as int)" for i in range(n_hashes)]
    return f"case when id is not null and m is not null then array_distinct(array({', '.join(one)})) end"


def install(spark: SparkSession, sf_dir: str, m: int = 256) -> None:
    """Registers, for this session, the views ``cut_edges``, ``cut_vertices``, ``cut_members`` (event types by day) and
    ``cut_phi`` (exact value and estimate at ``m``), the functions ``cut_slots(id, m)`` and ``cut_pair(a, b)`` as SQL
    expressions, and the table function ``cut_slot_rows(id, m)``. Views are plans: nothing is computed before a query
    asks, and its filters reach them."""
    edges = t.order_succession(spark, sf_dir)
    own = windows.members(t.by_topic(t.activations(spark, sf_dir), ""), "tumbling")
    views: dict[str, DataFrame] = {
        "cut_edges": edges,
        "cut_vertices": graph.degrees(edges),
        "cut_members": own,
        "cut_phi": snapshot.rank_filter_conductance(edges, windows.rank_members(own, TW), TW, m),
    }
    for name, df in views.items():
        df.createOrReplaceTempView(name)
    spark.sql(f"create or replace temporary function cut_slots(id bigint, m int) returns array<int> return {_slots_text()}")
    spark.sql("create or replace temporary function cut_pair(a bigint, b bigint) returns bigint return (a + b) * (a + b + 1) div 2 + b")
    spark.udtf.register("cut_slot_rows", F.udtf(SlotRows, returnType="slot int"))
