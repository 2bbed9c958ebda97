"""Words as every operator of this subpackage cuts them: maximal runs of ``[^\\x20\\x09-\\x0D]``."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The six separators of words, as a regular-expression class body.
SPACE = r"\x20\x09-\x0D"
#: ASCII lower-casing of UTF-8 bytes; bytes of other letters are above 0x7F and stay.
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names like these that no column of ``df`` has."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name = "_" + name
        out.append(name)
    return out


def utf8(text: str | Column) -> Column:
    """UTF-8 bytes of a text column, null as empty. ``bytes.split()`` then cuts exactly these words."""
    return F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit("")).cast("binary")
