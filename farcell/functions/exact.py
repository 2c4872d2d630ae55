"""Exact integer geometry on the driver, for the few points that decide an answer (hull corners, cells)."""

from __future__ import annotations

import math
from collections.abc import Iterable
from dataclasses import dataclass
from fractions import Fraction
from typing import NamedTuple

SIDE = 100_000


class Pt(NamedTuple):
    x: int
    y: int
    pid: int = -1


def turn(o, a, b) -> int:
    """Twice the signed area of o, a, b; positive for a left turn."""
    return (a[0] - o[0]) * (b[1] - o[1]) - (a[1] - o[1]) * (b[0] - o[0])


def d2(a, b) -> int:
    return (a[0] - b[0]) ** 2 + (a[1] - b[1]) ** 2


def hull_of(points: Iterable[Pt]) -> list[Pt]:
    """Corners counter-clockwise from the lowest (x, y); none inside an edge; the lowest pid of a location."""
    first: dict[tuple[int, int], Pt] = {}
    for p in points:
        at = (p.x, p.y)
        if at not in first or p.pid < first[at].pid:
            first[at] = p
    own = sorted(first.values())
    if len(own) < 3:
        return own

    def chain(ordered):
        out: list[Pt] = []
        for p in ordered:
            while len(out) > 1 and turn(out[-2], out[-1], p) <= 0:
                out.pop()
            out.append(p)
        return out[:-1]

    return chain(own) + chain(reversed(own))


def side_of(ring: list[Pt], p) -> int:
    """1 strictly inside, 0 on the border, -1 outside."""
    if not ring:
        return -1
    if len(ring) == 1:
        return 0 if ring[0][:2] == tuple(p[:2]) else -1
    if len(ring) == 2:
        a, b = ring
        on = turn(a, b, p) == 0 and min(a.x, b.x) <= p[0] <= max(a.x, b.x) and min(a.y, b.y) <= p[1] <= max(a.y, b.y)
        return 0 if on else -1
    turns = [turn(a, b, p) for a, b in zip(ring, ring[1:] + ring[:1])]
    return -1 if min(turns) < 0 else int(min(turns) > 0)


def half_plane(q, c) -> tuple[int, int, int]:
    """(a, b, c0): the points with a*x + b*y <= c0 are no nearer to q than to c."""
    return 2 * (q[0] - c[0]), 2 * (q[1] - c[1]), q[0] ** 2 + q[1] ** 2 - c[0] ** 2 - c[1] ** 2


@dataclass
class FarCell:
    """cons: half-planes that cut; ring: its polygon in exact fractions; box: integers rounded outward, None if empty."""

    q: tuple[int, int]
    cons: list[tuple[int, int, int]]
    ring: list[tuple[Fraction, Fraction]]

    @property
    def empty(self) -> bool:
        return not self.ring

    @property
    def box(self) -> tuple[int, int, int, int] | None:
        if not self.ring:
            return None
        xs, ys = zip(*self.ring)
        return math.floor(min(xs)), math.floor(min(ys)), math.ceil(max(xs)), math.ceil(max(ys))

    def edges(self) -> list[tuple[int, int, int]]:
        """The half-planes that still bound the polygon; the others follow from them within the space."""
        return [(a, b, c) for a, b, c in self.cons if any(a * x + b * y == c for x, y in self.ring)]

    def clip(self, plane: tuple[int, int, int]) -> bool:
        """Cut by one half-plane; whether anything was cut off."""
        a, b, c = plane
        over = [a * x + b * y - c for x, y in self.ring]
        if not over or max(over) <= 0:
            return False
        out = []
        for i, (p, d) in enumerate(zip(self.ring, over)):
            r, e = self.ring[i - 1], over[i - 1]
            if (d < 0 < e) or (e < 0 < d):
                t = Fraction(e) / (e - d)
                out.append((r[0] + t * (p[0] - r[0]), r[1] + t * (p[1] - r[1])))
            if d <= 0:
                out.append(p)
        self.ring = list(dict.fromkeys(out))
        self.cons.append(plane)
        return True


def clip_by(cell: FarCell, x, y) -> list[tuple[int, int]]:
    """Clips a cell by all the points of two arrays and returns the places that cut it, the deepest cut first.

    Depths are found for whole arrays in floating point; a point that is within their error of cutting is tried exactly.
    """
    import numpy as np

    qx, qy = cell.q
    a, b = 2.0 * (qx - x), 2.0 * (qy - y)
    c = float(qx * qx + qy * qy) - (x.astype(float) ** 2 + y.astype(float) ** 2)
    open_, cutters = np.nonzero((x != qx) | (y != qy))[0], []
    while len(open_) and not cell.empty:
        ring = np.array([(float(u), float(v)) for u, v in cell.ring])
        deep = np.full(len(open_), -np.inf)
        for u, v in ring:
            deep = np.maximum(deep, a[open_] * u + b[open_] * v - c[open_])
        slack = 1e-9 * (1.0 + np.abs(ring).max() * (np.abs(a[open_]) + np.abs(b[open_])) + np.abs(c[open_]))
        open_, deep = open_[deep > -slack], deep[deep > -slack]
        if not len(open_):
            break
        at = int(deep.argmax())
        px, py = int(x[open_[at]]), int(y[open_[at]])
        if cell.clip((2 * (qx - px), 2 * (qy - py), qx * qx + qy * qy - px * px - py * py)):
            cutters.append((px, py))
        open_ = np.delete(open_, at)
    return cutters


#: Coordinates stay within this bound, so squared distances and half-planes fit 64 bits.
WIDE = 1 << 29


def space_of(places: Iterable) -> tuple[int, int, int, int]:
    """The box of some places: of all points, or of their hull's corners."""
    xs, ys = zip(*((p[0], p[1]) for p in places))
    return min(xs), min(ys), max(xs), max(ys)


def open_cell(q, low: int = -WIDE, high: int = WIDE, space: tuple[int, int, int, int] | None = None) -> FarCell:
    """The whole space that points lie in, grown to hold q."""
    x0, y0, x1, y1 = space or (low, low, high, high)
    x0, y0, x1, y1 = min(x0, q[0]), min(y0, q[1]), max(x1, q[0]), max(y1, q[1])
    return FarCell((q[0], q[1]), [], [(Fraction(x), Fraction(y)) for x, y in ((x0, y0), (x1, y0), (x1, y1), (x0, y1))])


def far_cell(q, rivals: Iterable, low: int = -WIDE, high: int = WIDE, space: tuple[int, int, int, int] | None = None) -> FarCell:
    """The far cell of q among rivals; rivals at q's own place are left out."""
    cell = open_cell(q, low, high, space)
    for c in rivals:
        if (c[0], c[1]) != (q[0], q[1]):
            cell.clip(half_plane(q, c))
            if cell.empty:
                break
    return cell


def box_may_meet(cell: FarCell, box) -> bool:
    """False only if no point of the box is in the cell (each half-plane must hold at some corner)."""
    if cell.empty:
        return False
    x0, y0, x1, y1 = box
    own = cell.box
    if x1 < own[0] or own[2] < x0 or y1 < own[1] or own[3] < y0:
        return False
    return all(a * (x0 if a > 0 else x1) + b * (y0 if b > 0 else y1) <= c for a, b, c in cell.cons)


def box_may_cut(cell: FarCell, box) -> bool:
    """False only if no point of the box can shrink the cell: some cell corner must have a box corner further than q."""
    x0, y0, x1, y1 = box
    q = cell.q
    for vx, vy in cell.ring:
        far = max(abs(vx - x0), abs(vx - x1)) ** 2 + max(abs(vy - y0), abs(vy - y1)) ** 2
        if far > (vx - q[0]) ** 2 + (vy - q[1]) ** 2:
            return True
    return False


def box_distances(q, box) -> tuple[int, int, int]:
    """Squared min, max and minmax distance from q to a box (minmax: some point of a tight box is at most this near)."""
    x0, y0, x1, y1 = box
    dx, dy = max(x0 - q[0], 0, q[0] - x1), max(y0 - q[1], 0, q[1] - y1)
    fx, fy = max(abs(q[0] - x0), abs(q[0] - x1)), max(abs(q[1] - y0), abs(q[1] - y1))
    nx, ny = min(abs(q[0] - x0), abs(q[0] - x1)), min(abs(q[1] - y0), abs(q[1] - y1))
    return dx * dx + dy * dy, fx * fx + fy * fy, min(nx * nx + fy * fy, ny * ny + fx * fx)


def offset(pl, pr, side: int, p) -> int:
    """Signed distance from the line pl, pr times its length, positive on the wanted side."""
    return side * turn(pl, pr, p)


def box_offsets(pl, pr, side: int, box) -> tuple[int, int]:
    """(sound lower, upper) bound of the greatest offset in a tight box: every face carries a point."""
    x0, y0, x1, y1 = box
    c = {(x, y): offset(pl, pr, side, (x, y)) for x in (x0, x1) for y in (y0, y1)}
    faces = [((x0, y0), (x0, y1)), ((x1, y0), (x1, y1)), ((x0, y0), (x1, y0)), ((x0, y1), (x1, y1))]
    return max(min(c[a], c[b]) for a, b in faces), max(c.values())


def circle_samples(k: int, centre: int = SIDE // 2, radius: float = 2 * SIDE / math.sqrt(2)) -> list[tuple[int, int]]:
    """k points on a circle about the space, rounded to the lattice once."""
    return [(round(centre + radius * math.cos(2 * math.pi * i / k)), round(centre + radius * math.sin(2 * math.pi * i / k))) for i in range(k)]


def size_for(eps: float) -> int:
    """Samples that keep the edge error within eps of the enclosing radius, from the circle's bound."""
    return max(3, math.ceil(math.pi / math.sqrt(2 * eps)))


def to_segment(p, a, b) -> float:
    """Distance from p to the segment a, b."""
    dx, dy = b[0] - a[0], b[1] - a[1]
    n = dx * dx + dy * dy
    t = 0.0 if n == 0 else min(1.0, max(0.0, ((p[0] - a[0]) * dx + (p[1] - a[1]) * dy) / n))
    return math.hypot(p[0] - a[0] - t * dx, p[1] - a[1] - t * dy)


def edge_error(outer: list[Pt], inner: list[Pt]) -> float:
    """Greatest distance from a corner of the outer hull to the inner one's border or inside."""
    edges = list(zip(inner, inner[1:] + inner[:1])) if len(inner) > 1 else [(inner[0], inner[0])]
    return max((min(to_segment(p, a, b) for a, b in edges) if side_of(inner, p) < 0 else 0.0) for p in outer)
