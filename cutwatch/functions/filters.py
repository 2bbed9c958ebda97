"""Bloom and counting filters as Spark values.

A sparse filter is a sorted ``array<int>`` of set slots; a dense one ``array<long>`` of 63-bit-safe words, or packed
``binary``. A counting filter is long form, rows (key, slot, cnt), or ``map<int,int>``. Filters combine bitwise only
at equal m, hashes and seed.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cutwatch.functions.hashing import slots

WORD = 32


def build(df: DataFrame, key: Sequence[str], elem: str, m: int, n_hashes: int = 3, seed: int = 42, encoding: str = "sparse") -> DataFrame:
    """(key, f): a filter of every key's elements; null elements add nothing."""
    bits = df.select(*key, F.explode(slots(elem, m, n_hashes, seed)).alias("slot"))
    if encoding == "sparse":
        return bits.groupBy(*key).agg(F.array_sort(F.collect_set("slot")).alias("f"))
    if encoding != "dense":
        raise ValueError(f"unknown encoding {encoding}")
    # one word per (key, position) first, combined before the shuffle
    one = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("slot") % WORD).cast("int"))
    words = bits.groupBy(*key, F.floor(F.col("slot") / WORD).cast("int").alias("at")).agg(F.bit_or(one).alias("word"))
    filled = F.map_from_entries(F.collect_list(F.struct("at", "word")))
    n = -(-m // WORD)
    return words.groupBy(*key).agg(filled.alias("w")).select(*key, F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.coalesce(F.try_element_at("w", i), F.lit(0).cast("long"))).alias("f"))


def member(f: Column, id: Column, m: int, n_hashes: int = 3, seed: int = 42) -> Column:
    """Whether a sparse filter may hold ``id``: never false for an element."""
    return F.size(F.array_except(slots(id, m, n_hashes, seed), f)) == 0


def member_dense(f: Column, id: Column, m: int, n_hashes: int = 3, seed: int = 42) -> Column:
    return F.forall(slots(id, m, n_hashes, seed), lambda s: F.getbit(F.get(f, F.floor(s / WORD).cast("int")), s % WORD) == 1)


def intersect(a: Column, b: Column) -> Column:
    return F.array_sort(F.array_intersect(a, b))


def union(a: Column, b: Column) -> Column:
    return F.array_sort(F.array_union(a, b))


def intersect_dense(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def union_dense(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))


def popcount(f: Column) -> Column:
    """Set bits of a dense filter."""
    return F.aggregate(f, F.lit(0), lambda n, w: n + F.bit_count(w))


def estimate(x: Column, m: int, n_hashes: int = 3, method: str = "fill_log") -> Column:
    """Elements of a filter with ``x`` set bits: ``fill_log`` undoes collisions, ``fill_linear`` is x / k; a full
    filter counts m."""
    x = x.cast("double")
    if method == "fill_linear":
        return x / n_hashes
    if method != "fill_log":
        raise ValueError(f"unknown method {method}")
    return F.when(x >= m, F.lit(float(m))).otherwise(-F.lit(m / n_hashes) * F.log1p(-x / m))


def size_estimate(f: Column, m: int, n_hashes: int = 3, method: str = "fill_log") -> Column:
    """Elements of a sparse filter."""
    return estimate(F.size(f), m, n_hashes, method)


def overlap_estimate(a: Column, b: Column, m: int, n_hashes: int = 3, mode: str = "fill_log") -> Column:
    """Common elements of two sparse filters, from their bits alone."""
    if mode in ("fill_log", "fill_linear"):
        return estimate(F.size(F.array_intersect(a, b)), m, n_hashes, mode)
    if mode != "inclusion":
        raise ValueError(f"mode {mode} needs more than two filters; see operators.snapshot")
    n = lambda f: estimate(F.size(f), m, n_hashes)
    return n(a) + n(b) - n(F.array_union(a, b))


def cap(bits: int) -> int:
    return (1 << bits) - 1


def counting_build(df: DataFrame, key: Sequence[str], elem: str, m: int, n_hashes: int = 3, seed: int = 42, counter_bits: int = 2) -> DataFrame:
    """(key, slot, cnt) in long form; counters stop at their largest value."""
    hit = df.select(*key, F.explode(slots(elem, m, n_hashes, seed)).alias("slot"))
    return hit.groupBy(*key, "slot").agg(F.least(F.count(F.lit(1)), F.lit(cap(counter_bits))).cast("int").alias("cnt"))


def as_map(long_form: DataFrame, key: Sequence[str]) -> DataFrame:
    """(key, f map<int,int>) of a long form."""
    return long_form.groupBy(*key).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("slot", "cnt")))).alias("f"))


def _merge(a: Column, b: Column, each) -> Column:
    zero = lambda x: F.coalesce(x, F.lit(0))
    return F.map_filter(F.map_zip_with(a, b, lambda _, x, y: each(zero(x), zero(y)).cast("int")), lambda _, n: n > 0)


def cf_add(a: Column, b: Column, counter_bits: int = 2) -> Column:
    return _merge(a, b, lambda x, y: F.least(x + y, F.lit(cap(counter_bits))))


def cf_sub(a: Column, b: Column, counter_bits: int = 2, on_saturate: str = "clamp") -> Column:
    """Slot-wise difference, not below 0; with ``sticky`` a counter at its largest value is never lowered."""
    stuck = F.lit(cap(counter_bits))
    if on_saturate == "sticky":
        return _merge(a, b, lambda x, y: F.when(x >= stuck, x).otherwise(F.greatest(x - y, F.lit(0))))
    return _merge(a, b, lambda x, y: F.greatest(x - y, F.lit(0)))


def cf_min(a: Column, b: Column) -> Column:
    return _merge(a, b, F.least)


def cf_count(f: Column, m: int, n_hashes: int = 3, method: str = "sum") -> Column:
    """Elements of a counting filter: sum of counters / k, or by the fill of its slots."""
    if method == "sum":
        return F.aggregate(F.map_values(f), F.lit(0).cast("long"), lambda n, c: n + c) / n_hashes
    return estimate(F.size(f), m, n_hashes)


def pack(f: Column, m: int, bits: int = 1) -> Column:
    """Packed ``binary`` of a sparse filter (bits=1) or of a counting map."""
    kind = "array<int>" if bits == 1 else "map<int,int>"

    def one(x: pd.Series) -> pd.Series:
        return pd.Series([None if v is None else packed(v, m, bits) for v in x], dtype=object)

    return F.pandas_udf(one, "binary")(f.cast(kind))


def packed(v, m: int, bits: int) -> bytes:
    counts = np.zeros(m, dtype=np.uint8)
    if bits == 1:
        counts[np.asarray(v, dtype=np.int64)] = 1
    else:
        for slot, n in v.items() if isinstance(v, dict) else v:
            counts[slot] = n
    grid = ((counts[:, None] >> np.arange(bits)) & 1).astype(np.uint8)
    return np.packbits(grid.reshape(-1), bitorder="little").tobytes()


def unpacked(raw: bytes, m: int, bits: int) -> np.ndarray:
    """Counters (0 or 1 for bits=1) of a packed filter."""
    grid = np.unpackbits(np.frombuffer(raw, np.uint8), count=m * bits, bitorder="little").reshape(m, bits)
    return (grid.astype(np.int64) << np.arange(bits)).sum(1)


def unpack(f: Column, m: int, bits: int = 1) -> Column:
    """Inverse of ``pack``: array<int> of slots, or map<int,int>."""

    def one(x: pd.Series) -> pd.Series:
        out = []
        for v in x:
            counts = None if v is None else unpacked(v, m, bits)
            at = None if counts is None else np.flatnonzero(counts)
            out.append(None if v is None else at.astype(np.int32) if bits == 1 else {int(s): int(counts[s]) for s in at})
        return pd.Series(out, dtype=object)

    return F.pandas_udf(one, "array<int>" if bits == 1 else "map<int,int>")(f)


def choose_encoding(degree: Column, m: int, n_hashes: int = 3) -> Column:
    """'sparse' where 4-byte slots take less room than m bits."""
    return F.when(4 * n_hashes * degree < m / 8, "sparse").otherwise("dense")
