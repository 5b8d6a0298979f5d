"""Predicates and measures of boxes as column expressions.

Boxes have columns x0, x1, y0, y1, ...; queries x_lo, x_hi, ..., where null is an open side. Plain comparisons of
columns reach the Parquet scan.
"""

from __future__ import annotations

from functools import reduce
from operator import and_, mul

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.sources.datasets import AXES

LOW, HIGH = float("-inf"), float("inf")


def _q(c: str, end: str, q: str) -> Column:
    return F.coalesce(F.col(f"{q}{c}_{end}"), F.lit(LOW if end == "lo" else HIGH))


def _b(c: str, end: int, b: str) -> Column:
    return F.col(f"{b}{c}{end}")


def intersects(d: int, b: str = "", q: str = "") -> Column:
    """The closed box meets the closed query."""
    return reduce(and_, [(_b(c, 0, b) <= _q(c, "hi", q)) & (_b(c, 1, b) >= _q(c, "lo", q)) for c in AXES[:d]])


def inside(d: int, b: str = "", q: str = "") -> Column:
    return reduce(and_, [(_b(c, 0, b) >= _q(c, "lo", q)) & (_b(c, 1, b) <= _q(c, "hi", q)) for c in AXES[:d]])


def contains_query(d: int, b: str = "", q: str = "") -> Column:
    return reduce(and_, [(_b(c, 0, b) <= _q(c, "lo", q)) & (_b(c, 1, b) >= _q(c, "hi", q)) for c in AXES[:d]])


def disjoint(d: int, b: str = "", q: str = "") -> Column:
    return ~intersects(d, b, q)


def meets(lo, hi, d: int) -> Column:
    """Like intersects, for one query given as numbers: literal comparisons that the scan can push down."""
    tests = [F.lit(True)]
    for i, c in enumerate(AXES[:d]):
        if hi[i] != HIGH:
            tests.append(F.col(f"{c}0") <= F.lit(float(hi[i])))
        if lo[i] != LOW:
            tests.append(F.col(f"{c}1") >= F.lit(float(lo[i])))
    return reduce(and_, tests)


def side(c: str, b: str = "", q: str = "", boundary: str = "closed") -> Column:
    """0: meets the query on this axis, 1: below it, 2: above it; half_open: touching the upper face is above."""
    beyond = _b(c, 0, b) >= _q(c, "hi", q) if boundary == "half_open" else _b(c, 0, b) > _q(c, "hi", q)
    return F.when(_b(c, 1, b) < _q(c, "lo", q), 1).when(beyond, 2).otherwise(0)


def side_code(d: int, b: str = "", q: str = "", boundary: str = "closed") -> Column:
    """All sides of a box as one number in base 3, the first axis lowest."""
    return reduce(lambda a, x: a + x, [side(c, b, q, boundary) * 3**i for i, c in enumerate(AXES[:d])]).cast("int")


def topology(d: int, b: str = "", q: str = "") -> Column:
    """Which query faces cut the box: two bits an axis (1: lower face, 2: upper face), in base 4."""
    out = F.lit(0)
    for i, c in enumerate(AXES[:d]):
        low = (_b(c, 0, b) < _q(c, "lo", q)) & (_q(c, "lo", q) <= _b(c, 1, b))
        high = (_b(c, 0, b) <= _q(c, "hi", q)) & (_q(c, "hi", q) < _b(c, 1, b))
        out = out + (low.cast("int") + 2 * high.cast("int")) * 4**i
    return out.cast("int")


def max_extents(boxes: DataFrame, d: int) -> DataFrame:
    """One row: the largest extent on each axis (e_x, e_y, ...)."""
    return boxes.agg(*[F.max(F.col(f"{c}1") - F.col(f"{c}0")).alias(f"e_{c}") for c in AXES[:d]])


def extend_window(queries: DataFrame, extents: DataFrame, d: int) -> DataFrame:
    """Queries stretched downward by the largest extents, for methods that keep lower corners only."""
    rest = [c for c in queries.columns if c not in {f"{a}_lo" for a in AXES[:d]}]
    low = [(F.col(f"{c}_lo") - F.col(f"e_{c}")).alias(f"{c}_lo") for c in AXES[:d]]
    return queries.join(F.broadcast(extents)).select(*rest, *low)  # extents is one row


def side_lengths(d: int, b: str = "") -> list[Column]:
    return [_b(c, 1, b) - _b(c, 0, b) for c in AXES[:d]]


def volume(d: int, b: str = "") -> Column:
    return reduce(mul, side_lengths(d, b))


def margin(d: int, b: str = "") -> Column:
    """Half of the perimeter."""
    return reduce(lambda a, x: a + x, side_lengths(d, b))


def overlap(d: int, a: str, b: str) -> Column:
    """Common volume of two boxes."""
    parts = [F.greatest(F.least(_b(c, 1, a), _b(c, 1, b)) - F.greatest(_b(c, 0, a), _b(c, 0, b)), F.lit(0.0)) for c in AXES[:d]]
    return reduce(mul, parts)


def enlargement(d: int, a: str, b: str) -> Column:
    """Volume that box a gains when it must hold b as well."""
    grown = reduce(mul, [F.greatest(_b(c, 1, a), _b(c, 1, b)) - F.least(_b(c, 0, a), _b(c, 0, b)) for c in AXES[:d]])
    return grown - volume(d, a)


def mbb(d: int) -> list[Column]:
    """Aggregates of the box around all boxes of a group."""
    return [f(f"{c}{e}").alias(f"{c}{e}") for c in AXES[:d] for e, f in ((0, F.min), (1, F.max))]
