"""Hand layouts and equivalences of the methods on Spark."""

import random

import pytest
from pyspark.sql import functions as F

from farcell.functions.exact import Pt, d2, far_cell, hull_of
from farcell.operators import hull as H
from farcell.operators import owned as W
from farcell.operators import pages as G
from farcell.sources.points import load_points, read_points, save

MONO = [(1, 0, 0), (2, 5, 20), (3, 5, -20), (4, 40, 0), (5, 45, 5), (6, 90, 10), (7, 100, 0), (8, 95, -10)]
BI_P = [(1, 10, 60), (2, 20, 40), (3, 70, 55), (4, 30, 70), (5, 80, 30), (6, 90, 45), (7, 60, 65), (8, 95, 70)]
BI_Q = [(1, 0, 50), (2, 50, 50), (3, 100, 50)]
GONE = [(1, 0, 0), (2, 50, 80), (3, 100, 0), (4, 80, -40), (5, 20, -40), (6, 50, 10), (7, 55, 40), (8, 20, 25)]
HULL = [(1, -10, 60), (2, 70, 50), (3, 70, -50), (4, 30, -65), (5, -10, -60), (6, 60, 10), (7, 40, -10), (8, 50, 20), (9, -5, 0)]


def frame(spark, rows):
    return spark.createDataFrame(rows, "pid long, x long, y long")


def pids(df):
    return sorted(r.pid for r in df.collect())


def all_mono(points, q, page_rows=3):
    index = G.index_of(G.pack(points, page_rows))
    return [pids(x) for x in (W.mono_brute(points, q), W.mono_brute_early(points, q), W.mono_scan_cell(points, q), W.mono_hull_cell(points, q), G.progressive(index, q, wave=1)[0], G.progressive(index, q, defer="all")[0])]


@pytest.mark.parametrize("rows,q,want", [
    (MONO, (0, 0), [6, 7, 8]),
    (MONO + [(9, 0, 0)], (0, 0), [6, 7, 8]),
    ([(1, 0, 0), (2, 10, 0), (3, 10, 10), (4, 0, 10)], (5, 0), []),
    ([(1, 0, 0), (2, 5, 0), (3, 10, 0)], (20, 0), [1, 2, 3]),
    ([(1, 3, 3)], (4, 4), [1]),
    ([(1, 3, 3), (2, 3, 3)], (3, 3), [1, 2]),
    (HULL, (30, 5), []),
    (HULL, (90, 0), [9]),
    ([(2, 60, 0), (3, -10, 40), (4, -15, 35), (5, -5, 45)], (0, 0), []),
    ([(2, 60, 0)], (0, 0), [2]),
])
def test_one_colour_layouts(spark, rows, q, want):
    assert all_mono(frame(spark, rows), q) == [want] * 6


def test_empty_set(spark):
    none = frame(spark, [])
    assert H.collect_hull(none) == [] and pids(W.mono_hull_cell(none, (1, 1))) == [] and pids(W.mono_brute(none, (1, 1))) == []


def test_two_colour_layouts(spark):
    p, g = frame(spark, BI_P), frame(spark, BI_Q)
    ring = H.collect_hull(g)
    for q, want in ((BI_Q[0], [3, 5, 6, 7, 8]), (BI_Q[1], []), (BI_Q[2], [1, 2, 4])):
        assert pids(W.bi_brute(p, g, q[1:])) == pids(W.bi_cell(p, q[1:], ring)) == pids(W.bi_cell_of(p, g, q[1:])) == want
    sites, members = frame(spark, [(1, 10, 20), (2, 15, 60), (3, 40, -10), (4, 95, 60)]), frame(spark, [(1, 0, 0), (2, 100, 10), (3, 50, 90), (4, 50, 30)])
    ring = H.collect_hull(members)
    assert [pids(W.bi_cell(sites, r[1:], ring)) for r in ((1, 0, 0), (2, 100, 10), (3, 50, 90), (4, 50, 30))] == [[4], [1, 2], [3], []]
    assert {r.qid: r.n_owned for r in W.census(sites, members).collect()} == {1: 1, 2: 2, 3: 1, 4: 0}


def test_random_equivalence(spark):
    rng = random.Random(5)
    rows = [(i, rng.randrange(60), rng.randrange(60)) for i in range(80)]
    points = frame(spark, rows).persist()
    index = G.index_of(G.pack(points, 5).persist())
    ring = H.collect_hull(points)
    assert ring == hull_of([Pt(x, y, i) for i, x, y in rows])
    for q in [(-5, 10), (59, 59), (30, 70), (ring[0].x, ring[0].y)]:
        own = [Pt(x, y, i) for i, x, y in rows]
        want = sorted(p.pid for p in own if all(d2(p, r) <= d2(p, q) for r in own))
        got = {o: pids(G.progressive(index, q, order=o, wave=w, defer=d)[0]) for o, w, d in (("min", 1, "all"), ("max", 2, "bounded"), ("minmax", 64, "bounded"))}
        assert all(x == want for x in got.values()) and pids(W.mono_hull_cell(points, q, ring)) == want


def test_delete_every_corner_three_ways(spark):
    rng = random.Random(8)
    for rows in (GONE, [(i, rng.randrange(40), rng.randrange(40)) for i in range(70)]):
        points = frame(spark, rows).persist()
        index, ring = G.index_of(G.pack(points, 4).persist()), H.collect_hull(points)
        for c in ring:
            want = hull_of([Pt(x, y, i) for i, x, y in rows if i != c.pid])
            assert G.hull_delta(ring, "delete", c, index) == want == G.hull_delta(ring, "delete", c, index, how="triangle")
    index = G.index_of(G.pack(frame(spark, GONE), 4))
    assert {p.pid for p in G.hull_delta(hull_of([Pt(x, y, i) for i, x, y in GONE]), "delete", Pt(50, 80, 2), index)} == {1, 5, 4, 3, 7, 8}


def test_insert_inside_outside_and_non_corner(spark):
    index = G.index_of(G.pack(frame(spark, GONE), 4))
    ring = hull_of([Pt(x, y, i) for i, x, y in GONE])
    assert G.hull_delta(ring, "insert", Pt(50, 0, 99)) == ring and Pt(200, 0, 99) in G.hull_delta(ring, "insert", Pt(200, 0, 99))
    assert G.hull_delta(ring, "delete", Pt(50, 10, 6), index) == ring


def test_straddling_page_and_ties_of_the_probe(spark):
    rows = [(1, 2, 1), (2, 9, 8), (3, 1, 4), (4, 2, 5)]
    pages = frame(spark, rows).withColumn("page_id", F.expr("if(pid <= 2, 0L, 1L)")).withColumn("slab", F.lit(0).cast("long")).select("page_id", "slab", "pid", "x", "y")
    index = G.index_of(pages)
    for prune in (True, False):
        assert [p.pid for p in G.far_vertices(index, [(Pt(0, 0), Pt(10, 10))], Pt(0, 10), set(), prune)] == [4]
    one = G.index_of(pages.where("pid = 3"))
    assert [p.pid for p in G.far_vertices(one, [(Pt(0, 0), Pt(10, 10))], Pt(0, 10), set())] == [3]


def test_hull_over_pages_equals_scan(spark, sf):
    points = load_points(spark, sf, "PT_CLUST").persist()
    index, want = G.index_of(G.pack(points, 20).persist()), H.collect_hull(points)
    for order in ("far", "depth"):
        ring, touched = G.hull_pages(index, order)
        assert ring == want and touched <= len(index.boxes)


def test_range_pages_cover_all(spark, sf):
    points = load_points(spark, sf, "PT_ORDERS")
    pages = G.pack(points, 50, "range").persist()
    assert pages.count() == points.count() and max(r["count"] for r in pages.groupBy("page_id").count().collect()) <= 50
    index = G.index_of(pages)
    assert pids(G.progressive(index, (0, 0))[0]) == pids(W.mono_hull_cell(points, (0, 0)))


def test_page_accesses_rank_as_published(spark, sf):
    """Hull cell <= progressive << early-stop brute force; a larger group owns less and touches fewer pages."""
    points = load_points(spark, sf, "PT_CUST").persist()
    pages = G.pack(points, 10).persist()
    index, ring = G.index_of(pages), H.collect_hull(points)
    brute = len(index.boxes) + len(index.boxes) ** 2 // 2
    for q in ((0, 0), (100_000, 100_000), (-20_000, 50_000)):
        cell = W.mono_cell(ring, q)
        by_hull = G.page_hits(pages, cell.cons).count()
        answer, touched = G.progressive(index, q)
        assert by_hull <= touched <= brute / 4 and pids(answer) == pids(W.mono_hull_cell(points, q, ring))
    few, many = (hull_of(list(map(lambda r: Pt(r.x, r.y, r.pid), load_points(spark, sf, "PT_PART").where(f"pid <= {n}").collect()))) for n in (10, 200))
    mean = lambda ring: sum(G.page_hits(pages, far_cell(c, ring).cons).count() for c in ring) / len(ring)
    assert mean(many) <= mean(few)


def test_kernel_answers_are_close(spark, sf):
    p, g = load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "PT_PART")
    exact, kernel = H.collect_hull(g), H.kernel_hull(g, 40)
    assert {(c.x, c.y) for c in kernel} <= {(r.x, r.y) for r in g.collect()} and len(kernel) <= 40
    q = kernel[0]
    row = W.answer_quality(W.bi_cell(p, q, exact), W.bi_cell_approx(p, q, kernel)).first()
    assert row.recall >= 0.9
    assert len(H.kernel_hull(g, eps=0.02, exact=exact)) >= 3


def test_plans(spark, sf):
    """Box and cell stay in code generation, empty answers need no scan, owners need no shuffle."""
    p = load_points(spark, sf, "PT_ORDERS")
    ring = H.collect_hull(load_points(spark, sf, "QG_SUPP"))
    explain = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "LocalTableScan <empty>" in explain(W.bi_cell(p, (50_000, 50_000), ring))
    plan = explain(W.assign_owner(p, ring))
    assert "Exchange" not in plan and "Python" not in plan and "o_totalprice" in plan and "o_custkey" not in plan
    assert "CartesianProduct" not in explain(W.census(p, load_points(spark, sf, "QG_SUPP"), ring))
    from farcell.plans.methods import cell_filter_scan

    assert "GreaterThanOrEqual(o_totalprice" in explain(cell_filter_scan(spark, sf))


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_round_trips(spark, sf, tmp_path, kind):
    points = load_points(spark, sf, "PT_CUST")
    save(points, f"file://{tmp_path}/{kind}", kind)
    assert sorted(map(tuple, read_points(spark, f"file://{tmp_path}/{kind}", kind).collect())) == sorted(map(tuple, points.collect()))


def test_whole_workloads_count_every_point(spark, sf):
    """No sample of the asked points: counts of each site over all of P, rivals by brute force."""
    from farcell.plans import catalog
    from farcell.plans.methods import SITES
    from farcell.plans.workloads import _MONO_SITES, _grown

    for key, points, sites in (("w_mono_un", load_points(spark, sf, "PT_ORDERS"), _MONO_SITES), ("w_mono_map", load_points(spark, sf, "PT_MAP"), _MONO_SITES), ("w_scale_mono", _grown(spark, sf, 4), SITES)):
        own = [Pt(r.x, r.y, r.pid) for r in points.collect()]
        ring = hull_of(own)
        most = [(p, max(d2(p, r) for r in ring)) for p in own]
        want = {i: sum(d2(p, Pt(x, y)) >= m for p, m in most) for i, x, y in sites}
        assert {r.qid: r.n_owned for r in catalog.queries()[key](spark, sf).collect()} == want


def test_kernel_cell_where_the_kernel_box_does_not_hold_the_points(spark):
    """A square of points and a kernel of its middle right side: points left of the kernel's box are owned too."""
    rng = random.Random(3)
    rows = [(i, rng.randrange(1000), rng.randrange(1000)) for i in range(400)]
    points, q = frame(spark, rows), (1500, 500)
    kernel = H.kernel_hull(points, samples=[(2000, 400), (2000, 600), (900, 2000)])
    want = sorted(i for i, x, y in rows if all((x - q[0]) ** 2 + (y - q[1]) ** 2 >= d2((x, y), c) for c in kernel))
    got = pids(W.mono_hull_cell_approx(points, q, samples=[(2000, 400), (2000, 600), (900, 2000)]))
    assert got == want and min(x for i, x, _ in rows if i in set(want)) < min(c.x for c in kernel)


def test_policies_stay_exact_and_kernels_are_flagged(spark, sf):
    p, g = load_points(spark, sf, "PT_ORDERS").persist(), load_points(spark, sf, "PT_PART")
    for q in ((0, 0), (120_000, 130_000)):
        for rows in (W.mono_policy(p, q, limit=2), W.mono_policy(p, q)):
            found = rows.collect()
            assert all(r.exact for r in found) and sorted(r.pid for r in found) == pids(W.mono_hull_cell(p, q))
    assert {r.exact for r in W.mono_policy(p, (0, 0), limit=2, policy="kernel").collect()} == {False}
    for c in H.collect_hull(g)[:3]:
        assert pids(W.bi_cell_of(p, g, (c.x, c.y), limit=2)) == pids(W.bi_cell_of(p, g, (c.x, c.y)))


def test_many_sites_share_the_waves(spark, sf):
    p = load_points(spark, sf, "PT_ORDERS").persist()
    index = G.index_of(G.pack(p, 30).persist())
    sites = [(1, 0, 0), (2, 100_000, 100_000), (3, 50_000, 50_000), (4, -20_000, 50_000), (5, 120_000, 130_000)]
    answer, touched = G.progressive_many(index, sites)
    want = {(i, pid) for i, x, y in sites for pid in pids(W.mono_hull_cell(p, (x, y)))}
    assert {tuple(r) for r in answer.collect()} == want and set(touched) == {1, 2, 3, 4, 5}
    tracker, before = spark.sparkContext.statusTracker(), 0
    spark.sparkContext.setJobGroup("many", "")
    G.progressive_many(index, sites * 8)
    assert before < len(tracker.getJobIdsForGroup("many")) <= 20
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def test_stored_index_reads_only_its_folders(spark, sf, tmp_path):
    points = load_points(spark, sf, "PT_ORDERS")
    path = f"file://{tmp_path}/index"
    G.save_index(G.pack(points, 30), path)
    index = G.load_index(spark, path)
    assert index.boxes == G.index_of(G.pack(points, 30)).boxes
    ring = H.collect_hull(points)
    assert pids(G.cell_scan(index, W.mono_cell(ring, (0, 0)))) == pids(W.mono_hull_cell(points, (0, 0))) == pids(G.progressive(index, (0, 0))[0])
    few = index.read(list(index.boxes)[:2])
    plan = few._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(slab" in plan or "PartitionFilters: [slab" in plan
    assert "PushedFilters: [In(page_id" in plan
    scan = next(node for node in [few._jdf.queryExecution().executedPlan()])
    assert scan is not None and few.select(F.input_file_name()).distinct().count() == 1


def test_deletion_reads_few_pages_and_prunes(spark, sf):
    points = load_points(spark, sf, "PT_ORDERS").persist()
    index, ring = G.index_of(G.pack(points, 20).persist()), H.collect_hull(points)
    index.touched = set()
    assert G.delete_corners(ring, [ring[0]], index)[ring[0].pid] == hull_of([Pt(r.x, r.y, r.pid) for r in points.where(F.col("pid") != ring[0].pid).collect()])
    assert len(index.touched) < len(index.boxes) / 4


def test_far_diagram_cells_hold_their_points(spark, sf):
    p, g = load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "QG_SUPP")
    exact = F.forall("cons", lambda c: c["a"] * F.col("x") + c["b"] * F.col("y") <= c["c"])
    cells = W.far_diagram(g)
    assert cells.columns == ["owner", "cons", "x0", "y0", "x1", "y1"]
    counted = {r.owner: r["count"] for r in p.crossJoin(cells).where(exact).groupBy("owner").count().collect()}
    assert counted == {r.qid: r.n_owned for r in W.census(p, g).where("n_owned > 0").collect()}
