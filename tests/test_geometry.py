"""Exact kernels against exhaustive or random checks; no Spark."""

import math
import random

from hypothesis import given, settings
from hypothesis import strategies as st

from farcell.functions.exact import Pt, box_distances, box_may_cut, box_may_meet, box_offsets, circle_samples, d2, edge_error, far_cell, half_plane, hull_of, offset, side_of, size_for, turn
from farcell.operators.hull import DriverHull


def cloud(n, side, seed):
    rng = random.Random(seed)
    return [Pt(rng.randrange(side), rng.randrange(side), i) for i in range(n)]


def owned(q, rivals, points):
    return {p.pid for p in points if all(d2(p, r) <= d2(p, q) for r in rivals if (r.x, r.y) != (q[0], q[1]))}


def in_cons(cell, p):
    every = [not cell.empty and all(a * p[0] + b * p[1] <= c for a, b, c in cons) for cons in (cell.cons, cell.edges())]
    assert every[0] == every[1]
    return every[0]


def test_hull_of_small_and_degenerate():
    assert hull_of([]) == [] and hull_of([Pt(3, 3, 5), Pt(3, 3, 2)]) == [Pt(3, 3, 2)]
    assert hull_of([Pt(0, 0), Pt(5, 0), Pt(10, 0)]) == [Pt(0, 0), Pt(10, 0)]
    square = [Pt(x, y, 10 * x + y) for x in range(5) for y in range(5)]
    assert [p[:2] for p in hull_of(square)] == [(0, 0), (4, 0), (4, 4), (0, 4)]


def test_hull_contains_all_and_turns_left():
    for seed in range(40):
        points = cloud(30, 12, seed)
        ring = hull_of(points)
        if len(ring) > 2:
            assert all(turn(a, b, c) > 0 for a, b, c in zip(ring, ring[1:] + ring[:1], ring[2:] + ring[:2]))
        assert all(side_of(ring, p) >= 0 for p in points)


def test_half_plane_side():
    assert half_plane((0, 0), (60, 0)) == (-120, 0, -3600)


def test_cell_is_ownership():
    for seed in range(60):
        points, q = cloud(25, 30, seed), Pt(*random.Random(seed + 1000).choices(range(-10, 40), k=2))
        cell = far_cell(q, points, 0, 30)
        assert {p.pid for p in points if in_cons(cell, p)} == owned(q, points, points)
        by_hull = far_cell(q, hull_of([*points, q]), 0, 30)
        assert {p.pid for p in points if in_cons(by_hull, p)} == owned(q, points, points)


def test_inner_sites_own_nothing():
    for seed in range(40):
        points = cloud(20, 20, seed)
        ring = hull_of(points)
        for q in points:
            if side_of(ring, q) > 0:
                assert not owned(q, [p for p in points if p != q], points)


def test_boxes_never_prune_wrongly():
    for seed in range(60):
        rng = random.Random(seed)
        points, q = cloud(12, 40, seed), Pt(rng.randrange(-20, 60), rng.randrange(-20, 60))
        cell = far_cell(q, cloud(6, 40, seed + 99), 0, 40)
        box = (min(p.x for p in points), min(p.y for p in points), max(p.x for p in points), max(p.y for p in points))
        if any(in_cons(cell, p) for p in points):
            assert box_may_meet(cell, box)
        near, far, middle = box_distances(q, box)
        assert all(near <= d2(p, q) <= far for p in points) and min(d2(p, q) for p in points) <= middle
        if not cell.empty and not box_may_cut(cell, box):
            before = list(cell.ring)
            for p in points:
                assert (p.x, p.y) == (q.x, q.y) or not cell.clip(half_plane(q, p))
            assert cell.ring == before
        pl, pr = Pt(0, 0), Pt(10, 7)
        low, high = box_offsets(pl, pr, 1, box)
        best = max(offset(pl, pr, 1, p) for p in points)
        assert low <= best <= high


def test_straddling_box_must_not_evict():
    pl, pr = Pt(0, 0), Pt(10, 10)
    a, b = (2, 1, 9, 8), (1, 4, 2, 5)
    (low_a, high_a), (low_b, high_b) = box_offsets(pl, pr, 1, a), box_offsets(pl, pr, 1, b)
    assert low_a == -10 and high_a == 60 and low_b == 30 and high_b >= max(low_a, low_b)


def test_one_point_box_keeps_its_point():
    low, high = box_offsets(Pt(0, 0), Pt(10, 10), 1, (1, 4, 1, 4))
    assert low == high == 30


def test_kernel_error_follows_the_circle_bound():
    ring = [Pt(round(50_000 + 50_000 * math.cos(t * math.pi / 1000)), round(50_000 + 50_000 * math.sin(t * math.pi / 1000)), t) for t in range(2000)]
    outer, errors = hull_of(ring), []
    for k in (10, 20, 40, 80):
        samples = circle_samples(k)
        inner = hull_of([min(ring, key=lambda p: (d2(p, s), p)) for s in samples])
        errors.append(edge_error(outer, inner) / 50_000)
        assert abs(errors[-1] - (1 - math.cos(math.pi / k))) < 0.002
    assert errors == sorted(errors, reverse=True) and errors[1] < 0.0135 and size_for(0.01) == 23


@settings(deadline=None)
@given(st.lists(st.tuples(st.booleans(), st.integers(0, 12), st.integers(-4, 4), st.integers(-4, 4)), max_size=40), st.integers(1, 5))
def test_driver_hull_follows_every_update(updates, every):
    live, rows = DriverHull(), {}
    for k, (insert, pid, x, y) in enumerate(updates):
        if insert:
            live.insert(Pt(x, y, pid))
            rows[pid] = Pt(x, y, pid)
        else:
            live.delete(pid)
            rows.pop(pid, None)
        if k % every == 0:
            assert live.corners == hull_of(rows.values())
    assert live.corners == hull_of(rows.values())
