"""Bounded tables of a Python worker, for values that are computed again and again.

A worker is kept between tasks, so what one operator remembers would stay while others run. Here a worker holds the
tables of one operator at a time, and each table at most ``LIMIT`` bytes: it starts afresh beyond. Results never
depend on what is remembered.
"""

from __future__ import annotations

from collections.abc import Callable, Hashable

#: Bytes of a table's keys and values; and what an entry costs besides, in a dict and as two objects.
LIMIT, ENTRY = 24 << 20, 180


class Memo(dict):
    """Key -> ``of(key)``, computed when first asked for. ``trim`` is called between texts."""

    def __init__(self, of: Callable, limit: int = LIMIT):
        super().__init__()
        self.of, self.limit, self.held = of, limit, 0

    def __missing__(self, key):
        value = self[key] = self.of(key)
        self.held += ENTRY + len(key) + (len(value) if hasattr(value, "__len__") else 0)
        return value

    def trim(self) -> None:
        if self.held > self.limit:
            self.clear()
            self.held = 0


_tables: dict[Hashable, object] = {}


def kept(operator: str, key: Hashable, make: Callable[[], object]):
    """The worker's table of ``operator`` under ``key``; those of other operators go."""
    for other in [k for k in _tables if k[0] != operator]:
        del _tables[other]
    if (operator, key) not in _tables:
        _tables[operator, key] = make()
    return _tables[operator, key]
