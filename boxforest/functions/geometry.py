"""Columns over closed axis-parallel boxes held in flat columns ``lo0, hi0, lo1, hi1, ...``.

A side of length zero is *degenerate*: it has no part in a volume, and an interval covers it fully or not
at all. Everything is built from least/greatest and arithmetic, so it stays in generated code.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def col(alias: str, name: str) -> Column:
    return F.col(f"{alias}.{name}" if alias else name)


def side(alias: str, k: int) -> Column:
    return col(alias, f"hi{k}") - col(alias, f"lo{k}")


def product(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a * b, parts)


def conjunction(parts: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, parts)


def volume(d: int, alias: str = "") -> Column:
    """Product of the sides; 0 as soon as one is degenerate."""
    return product([side(alias, k) for k in range(d)])


def measure(d: int, alias: str = "") -> Column:
    """Product of the sides that are not degenerate (1 for a point)."""
    return product([F.when(side(alias, k) == 0, F.lit(1.0)).otherwise(side(alias, k)) for k in range(d)])


def overlap_length(a: str, b: str, k: int) -> Column:
    return F.greatest(F.lit(0.0), F.least(col(a, f"hi{k}"), col(b, f"hi{k}")) - F.greatest(col(a, f"lo{k}"), col(b, f"lo{k}")))


def overlap(d: int, a: str, b: str) -> Column:
    """Volume of the intersection."""
    return product([overlap_length(a, b, k) for k in range(d)])


def fraction(d: int, box: str, query: str) -> Column:
    """Share of the box inside the query; degenerate sides count 1 if the query's interval holds them."""
    parts = []
    for k in range(d):
        held = (col(box, f"lo{k}") >= col(query, f"lo{k}")) & (col(box, f"lo{k}") <= col(query, f"hi{k}"))
        parts.append(F.when(side(box, k) == 0, held.cast("double")).otherwise(overlap_length(box, query, k) / F.nullif(side(box, k), F.lit(0.0))))
    return product(parts)


def meets(d: int, a: str, b: str) -> Column:
    """Closed boxes have a point in common."""
    return conjunction([(col(a, f"lo{k}") <= col(b, f"hi{k}")) & (col(b, f"lo{k}") <= col(a, f"hi{k}")) for k in range(d)])


def contains(d: int, outer: str, inner: str) -> Column:
    return conjunction([(col(outer, f"lo{k}") <= col(inner, f"lo{k}")) & (col(inner, f"hi{k}") <= col(outer, f"hi{k}")) for k in range(d)])


def holds(d: int, box: str, point: str) -> Column:
    """The closed box holds the point (columns x0, x1, ...)."""
    return conjunction([col(point, f"x{k}").between(col(box, f"lo{k}"), col(box, f"hi{k}")) for k in range(d)])


def same_shape(d: int, a: str, b: str, tolerance: float = 1e-9) -> Column:
    """The sides of both boxes have the same proportions."""
    parts = [F.abs(side(a, k) * side(b, 0) - side(b, k) * side(a, 0)) <= tolerance * F.abs(side(a, k) * side(b, 0)) for k in range(1, d)]
    return conjunction(parts) if parts else F.lit(True)


def interleaved(cells: list[Column], bits: int) -> Column:
    """Morton key: the bits of the cell numbers, the first axis highest."""
    d, key = len(cells), F.lit(0).cast("long")
    for b in range(bits):
        for k, c in enumerate(cells):
            bit = F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long"))
            key = key + bit * F.lit(1 << (b * d + d - 1 - k))
    return key
