"""Functions for SQL callers: polygon test, hull aggregate, table functions. The DataFrame methods don't need them."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, LongType, StructField, StructType

from farcell.functions.exact import Pt, far_cell, hull_of, side_of

POINT = StructType([StructField(n, LongType()) for n in ("pid", "x", "y")])
OWNED = StructType([StructField(n, LongType()) for n in ("owner", "pid")])
PLANE = StructType([StructField(n, LongType()) for n in ("owner", "a", "b", "c")])


@F.pandas_udf(BooleanType())
def ring_contains(x: pd.Series, y: pd.Series, ring: pd.Series) -> pd.Series:
    """Whether a point is in or on a ring of corners, batch by batch."""
    return pd.Series([None if r is None or a is None or b is None else side_of([Pt(c["x"], c["y"], c["pid"]) for c in r], (a, b)) >= 0 for a, b, r in zip(x, y, ring)])


@F.pandas_udf(ArrayType(POINT))
def hull_agg(x: pd.Series, y: pd.Series, pid: pd.Series) -> object:
    """Corners of a group. Python aggregates have no partial step: give it prefiltered rows (see line_extremes) on large groups."""
    return [{"pid": p.pid, "x": p.x, "y": p.y} for p in hull_of(map(Pt, x.tolist(), y.tolist(), pid.tolist()))]


@F.udtf(returnType=POINT)
class HullPoints:
    """SELECT * FROM hull_points(TABLE(p) PARTITION BY ...): the corners of each partition of (pid, x, y) rows."""

    def __init__(self):
        self.rows: list[Pt] = []

    def eval(self, row):
        self.rows.append(Pt(row["x"], row["y"], row["pid"]))
        if len(self.rows) > 4096:
            self.rows = hull_of(self.rows)

    def terminate(self) -> Iterator[tuple]:
        for p in hull_of(self.rows):
            yield p.pid, p.x, p.y


@F.udtf(returnType=PLANE)
class OwnedCells:
    """SELECT * FROM owned_cells(TABLE(q)): the half-planes a*x + b*y <= c of every corner's far cell."""

    def __init__(self):
        self.rows: list[Pt] = []

    def eval(self, row):
        self.rows.append(Pt(row["x"], row["y"], row["pid"]))
        if len(self.rows) > 4096:
            self.rows = hull_of(self.rows)

    def terminate(self) -> Iterator[tuple]:
        ring = hull_of(self.rows)
        for q in ring:
            for a, b, c in far_cell(q, ring).edges():
                yield q.pid, a, b, c


@F.udtf(returnType=OWNED)
class BiOwned:
    """SELECT * FROM bi_owned(TABLE(p), ring): the points of (pid, x, y) rows with the corner of a ring of (pid, x, y) structs that is furthest.

    Give the ring as a literal or from a table of corners, not from hull_agg in the same statement. A point with a tie is given once for each of its corners; one without a place, or an empty or null ring, gives no rows.
    """

    def eval(self, row, ring):
        x, y = row["x"], row["y"]
        if ring and x is not None and y is not None:
            far = [((x - c["x"]) ** 2 + (y - c["y"]) ** 2, c["pid"]) for c in ring]
            most = max(far)[0]
            for d, owner in far:
                if d == most:
                    yield owner, row["pid"]


def register(spark: SparkSession) -> None:
    spark.udf.register("ring_contains", ring_contains)
    spark.udf.register("hull_agg", hull_agg)
    spark.udtf.register("hull_points", HullPoints)
    spark.udtf.register("owned_cells", OwnedCells)
    spark.udtf.register("bi_owned", BiOwned)
