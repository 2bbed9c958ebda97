"""Hash slots and pairing of ids, as column expressions that any SQL engine can reproduce.

A slot is ``(h1 + i * h2) mod m``: two weak hashes give all of them. The default family is affine modulo a prime in
64-bit arithmetic, so the same constants in SQL give the same bits.
"""

from __future__ import annotations

import random

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = (1 << 31) - 1
#: Fixed values: (a1, b1, a2, b2) of seed 42.
DEFAULT = (1588635695, 1117695901, 672536717, 1301868182)


def constants(seed: int = 42) -> tuple[int, int, int, int]:
    """Multipliers and offsets of the two affine hashes."""
    if seed == 42:
        return DEFAULT
    draw = random.Random(seed)
    return draw.randrange(1, PRIME), draw.randrange(PRIME), draw.randrange(1, PRIME), draw.randrange(PRIME)


def _col(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x


def slots(id: str | Column, m: int, n_hashes: int = 3, seed: int = 42, family: str = "affine", h2_nonzero: bool = True) -> Column:
    """Distinct slots of an id in a filter of ``m``; negative ids fail in the affine family, null gives null."""
    x = _col(id).cast("long")
    if family == "affine":
        a1, b1, a2, b2 = constants(seed)
        y = F.when(x < 0, F.raise_error(F.lit("slots: negative id")).cast("long")).otherwise(x % PRIME)
        h1, h2 = ((y * a1 + b1) % PRIME) % m, ((y * a2 + b2) % PRIME) % m
    elif family == "xxhash":
        h1, h2 = F.pmod(F.xxhash64(x, F.lit(seed)), F.lit(m)), F.pmod(F.xxhash64(x, F.lit(seed + 1)), F.lit(m))
    else:
        raise ValueError(f"unknown family {family}")
    if h2_nonzero:
        h2 = F.when(h2 == 0, F.lit(1).cast("long")).otherwise(h2)
    pair = F.when(x.isNotNull(), F.array(F.struct(h1.alias("h1"), h2.alias("h2"))))
    # each hash is evaluated once, then stepped
    stepped = F.transform(pair, lambda p: F.array(*(((p["h1"] + i * p["h2"]) % m).cast("int") for i in range(n_hashes))))
    return F.array_distinct(F.get(stepped, F.lit(0)))


def slots_sql(id: str, m: int, n_hashes: int = 3, seed: int = 42) -> str:
    """The affine slots as a DuckDB list expression."""
    a1, b1, a2, b2 = constants(seed)
    h1 = f"((({id} % {PRIME}) * {a1} + {b1}) % {PRIME}) % {m}"
    h2 = f"(case when ((({id} % {PRIME}) * {a2} + {b2}) % {PRIME}) % {m} = 0 then 1 else ((({id} % {PRIME}) * {a2} + {b2}) % {PRIME}) % {m} end)"
    return "list_distinct([" + ", ".join(f"cast(({h1} + {i} * {h2}) % {m} as integer)" for i in range(n_hashes)) + "])"


def pair_id(a: str | Column, b: str | Column, wide: bool = False) -> Column:
    """Unique id of an ordered pair: the diagonal numbering of pairs. Ids outside [0, 2^31) fail unless ``wide``,
    which numbers in decimals."""
    a, b = _col(a), _col(b)
    if wide:
        s = a.cast("decimal(19,0)") + b.cast("decimal(19,0)")
        half = F.when(s % 2 == 0, (s / 2).cast("decimal(19,0)") * (s + 1)).otherwise(((s + 1) / 2).cast("decimal(19,0)") * s)
        return (half + b.cast("decimal(19,0)")).cast("decimal(38,0)")
    a, b = a.cast("long"), b.cast("long")
    s = a + b
    even = F.when(s % 2 == 0, F.shiftright(s, 1) * (s + 1)).otherwise(F.shiftright(s + 1, 1) * s)
    fine = (a >= 0) & (b >= 0) & (a < 1 << 31) & (b < 1 << 31)
    return F.when(a.isNull() | b.isNull(), F.lit(None).cast("long")).when(fine, even + b).otherwise(F.raise_error(F.lit("pair_id: id out of range")).cast("long"))


def unpair_id(z: str | Column) -> Column:
    """Struct (a, b) with ``pair_id(a, b) = z``, for z from ids below 2^31."""
    z = _col(z).cast("long")
    guess = F.floor((F.sqrt(z.cast("double") * 8 + 1) - 1) / 2).cast("long")

    def first(w: Column) -> Column:
        return F.when(w % 2 == 0, F.shiftright(w, 1) * (w + 1)).otherwise(F.shiftright(w + 1, 1) * w)

    w = F.when(first(guess) > z, guess - 1).when(first(guess + 1) <= z, guess + 1).otherwise(guess)
    b = z - first(w)
    return F.struct((w - b).alias("a"), b.alias("b"))
