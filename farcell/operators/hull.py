"""Convex hulls: partition-local chains merged in a tree, prefilters, kernel hulls."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farcell.functions.columns import d2, hull_side
from farcell.functions.exact import Pt, circle_samples, edge_error, hull_of, size_for

#: Corners that the driver takes at most; a larger hull raises, and callers turn to kernel hulls or the page index.
DRIVER_CORNERS = 200_000
POINT = "pid long, x long, y long"
_SCHEMA = pa.schema([("pid", pa.int64()), ("x", pa.int64()), ("y", pa.int64())])


class HullTooLarge(RuntimeError):
    """The hull has more corners than the driver takes."""


def _prefilter(pid: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Rows that may be corners: extreme on their own y value, and not strictly inside the octagon of eight extremes."""
    order = np.lexsort((pid, x, y))
    ys = y[order]
    first = np.append(True, ys[1:] != ys[:-1])
    last = np.append(first[1:], True)
    # of points on one place the lowest pid: the row extremes keep the first of equal x at the left; at the right look back
    keep = order[first | last]
    right = np.nonzero(last)[0]
    xs = x[order]
    back = right.copy()
    while len(step := np.nonzero((back > 0) & (ys[back - 1] == ys[back]) & (xs[back - 1] == xs[back]))[0]):
        back[step] -= 1
    return np.unique(np.concatenate([keep, order[back]]))


def local_hulls(points: DataFrame) -> DataFrame:
    """The corners of each partition: a running hull over its batches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ring: list[Pt] = []
        for batch in batches:
            if batch.num_rows:
                pid, x, y = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
                keep = _prefilter(pid, x, y)
                ring = hull_of([*ring, *map(Pt, x[keep].tolist(), y[keep].tolist(), pid[keep].tolist())])
        if ring:
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in ring], pa.int64()) for k in (2, 0, 1)], schema=_SCHEMA)

    return points.select("pid", "x", "y").where("x is not null and y is not null").mapInArrow(run, POINT)


def collect_hull(points: DataFrame, merge_to: int = 16, limit: int = DRIVER_CORNERS) -> list[Pt]:
    """Corners of a point set: one scan, one small shuffle of partial hulls, then the driver."""
    partial = local_hulls(local_hulls(points).repartition(merge_to, "y"))
    rows = partial.limit(limit + 1).collect()
    if len(rows) > limit:
        raise HullTooLarge(f"over {limit} corners")
    return hull_of([Pt(r.x, r.y, r.pid) for r in rows])


def line_extremes(points: DataFrame) -> DataFrame:
    """Prefilter: a corner is least or greatest in x on its y value; map-side combined."""
    ends = points.groupBy("y").agg(F.min(F.struct("x", "pid")).alias("a"), F.max(F.struct("x", -F.col("pid"))).alias("b"))
    low = ends.select(F.col("a.pid").alias("pid"), F.col("a.x").alias("x"), "y")
    return low.union(ends.where("a.x <> b.x").select((-F.col("b.col2")).alias("pid"), F.col("b.x").alias("x"), "y"))


def direction_filter(points: DataFrame, directions: int = 8) -> DataFrame:
    """Prefilter: drops points strictly inside the polygon of the extremes in fixed directions; two scans, no shuffle of points."""
    ring = direction_hull(points, directions)
    return points.where(hull_side(ring) < 1) if len(ring) > 2 else points


def direction_hull(points: DataFrame, directions: int) -> list[Pt]:
    """Hull of the furthest points in fixed directions (one aggregation)."""
    unit = [(round(1000 * np.cos(2 * np.pi * i / directions)), round(1000 * np.sin(2 * np.pi * i / directions))) for i in range(directions)]
    aggs = [F.max(F.struct(F.col("x") * a + F.col("y") * b, -F.col("x"), -F.col("y"), -F.col("pid"))).alias(f"e{i}") for i, (a, b) in enumerate(unit)]
    row = points.agg(*aggs).first()
    return hull_of([Pt(-e[1], -e[2], -e[3]) for e in row if e is not None])


def kernel_hull(points: DataFrame, k: int | None = None, eps: float | None = None, exact: list[Pt] | None = None, samples: list[tuple[int, int]] | None = None) -> list[Pt]:
    """Inner hull of bounded size: for each sample on an enclosing circle the nearest point of the set, in one aggregation.

    With eps and the exact hull at hand the error is measured and k doubled until it holds (relative to the radius).
    """
    k = k or size_for(eps or 0.01)
    while True:
        spots = samples or circle_samples(k)
        near = [F.min(F.struct(d2(F.col("x"), F.col("y"), F.lit(a), F.lit(b)), "x", "y", "pid")).alias(f"s{i}") for i, (a, b) in enumerate(spots)]
        row = points.agg(*near).first()
        ring = hull_of([Pt(s[1], s[2], s[3]) for s in row if s is not None])
        if exact is None or eps is None or samples or k > 4096 or not ring:
            return ring
        radius = max(max(abs(p.x - q.x), abs(p.y - q.y)) for p in exact for q in exact) / 2 or 1
        if edge_error(exact, ring) <= eps * radius:
            return ring
        k *= 2


class DriverHull:
    """The hull of points held on the driver, under inserts and deletes; at most `limit` points.

    An insert inside the hull and a delete of a point that is no corner leave the corners as they are. Points outside wait
    until the corners are asked for and are then merged with them alone; a deleted corner costs one pass over the points.
    """

    def __init__(self, points: Iterable[Pt] = (), limit: int = DRIVER_CORNERS):
        self.limit, self._points, self._waiting = limit, {}, []
        self._ring: list[Pt] | None = []
        for p in points:
            self.insert(p)

    def insert(self, p: Pt) -> None:
        """Adds a point; one with a pid that is there already moves."""
        if p.pid in self._points:
            self.delete(p.pid)
        if len(self._points) >= self.limit:
            raise HullTooLarge(f"over {self.limit} points")
        self._points[p.pid] = p
        if self._ring is not None:
            self._waiting.append(p)

    def delete(self, pid: int) -> None:
        """Removes a point; an unknown pid changes nothing."""
        if self._points.pop(pid, None) is None or self._ring is None:
            return
        if any(c.pid == pid for c in self._ring):
            self._ring, self._waiting = None, []
        else:
            self._waiting = [p for p in self._waiting if p.pid != pid]

    @property
    def corners(self) -> list[Pt]:
        if self._ring is None:
            self._ring = hull_of(self._points.values())
        elif self._waiting:
            self._ring = hull_of([*self._ring, *self._waiting])
        self._waiting = []
        return self._ring


def hull_frame(spark: SparkSession, ring: list[Pt]) -> DataFrame:
    return spark.createDataFrame([(i, p.pid, p.x, p.y) for i, p in enumerate(ring)], "seq int, pid long, x long, y long")


def points_frame(spark: SparkSession, points) -> DataFrame:
    return spark.createDataFrame([(p.pid, p.x, p.y) for p in points], POINT)
