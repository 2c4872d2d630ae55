"""Column builders: distances, half-planes, cells and boxes inside whole-stage code generation."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from farcell.functions.exact import FarCell


def d2(ax, ay, bx, by) -> Column:
    """Squared distance on the lattice (bigint)."""
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def both(terms: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, terms, F.lit(True))


def in_planes(cons, x="x", y="y") -> Column:
    """Unrolled conjunction of a*x + b*y <= c with constants in the plan."""
    x, y = (F.col(c) if isinstance(c, str) else c for c in (x, y))
    return both([(F.lit(a) * x + F.lit(b) * y) <= F.lit(c) for a, b, c in cons])


def in_cell(cell: FarCell, x="x", y="y") -> Column:
    return F.lit(False) if cell.empty else in_planes(cell.edges(), x, y)


def hull_side(ring, x="x", y="y") -> Column:
    """1 strictly inside, 0 on the border, -1 outside a hull of three corners or more."""
    x, y = F.col(x), F.col(y)
    turns = [F.lit(b.x - a.x) * (y - a.y) - F.lit(b.y - a.y) * (x - a.x) for a, b in zip(ring, ring[1:] + ring[:1])]
    least = F.least(*turns)
    return F.when(least < 0, -1).when(least > 0, 1).otherwise(0)


def box_meets(cons) -> Column:
    """Whether a box (xmin..ymax columns) may meet all half-planes: the best corner is tried for each."""
    return both([F.lit(a) * F.col("xmin" if a > 0 else "xmax") + F.lit(b) * F.col("ymin" if b > 0 else "ymax") <= F.lit(c) for a, b, c in cons])


def box_inside(cons) -> Column:
    """Whether all of a box lies in all half-planes."""
    return both([F.lit(a) * F.col("xmax" if a > 0 else "xmin") + F.lit(b) * F.col("ymax" if b > 0 else "ymin") <= F.lit(c) for a, b, c in cons])
