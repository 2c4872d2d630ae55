"""Registered queries of the methods, variants, baselines and measures, each beside its SQL."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farcell.functions import columns as C
from farcell.functions.exact import SIDE, Pt, box_distances, box_offsets, edge_error, far_cell, half_plane, hull_of
from farcell.operators import hull as H
from farcell.operators import owned as W
from farcell.operators import pages as G
from farcell.plans import oracles as O
from farcell.sources.points import group_sql, load_group, load_points, points_sql, run_sql, table

#: Sites inside and outside the space and on its corners; the paper's own workload draws from the space alone.
SITES = [(1, 0, 0), (2, SIDE, SIDE), (3, 50_000, 50_000), (4, -20_000, 50_000), (5, SIDE, 0), (6, 120_000, 130_000)]
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def register(sql: str | None = None, name: str | None = None):
    def keep(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return keep


def query_points(n: int) -> list[tuple[int, int, int]]:
    """The fixed pseudo-random grid of query points."""
    return [(i, i * 48271 % (SIDE + 1), i * 69621 % (SIDE + 1)) for i in range(n)]


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionAll, frames)


def at_sites(method, sites=None) -> DataFrame:
    """(qid, pid) of a method at every site."""
    return union([method((x, y)).select(F.lit(i).cast("long").alias("qid"), "pid") for i, x, y in (sites or SITES)])


def flagged_at_sites(method, sites=None) -> DataFrame:
    """(qid, pid, exact) of a method at every site."""
    return union([method((x, y)).select(F.lit(i).cast("long").alias("qid"), "pid", "exact") for i, x, y in (sites or SITES)])


def _kernel_mono(src: str, k: int) -> str:
    """Points that sites own against the corners of a kernel hull alone."""
    return f"WITH k AS (SELECT pid, x, y FROM {O.kernel(src, k)} t), p AS ({src}), q(qid, x, y) AS {O.values(SITES[:2])}, m AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'k')}) AS most FROM p, k GROUP BY p.pid, p.x, p.y) SELECT q.qid, m.pid FROM q, m WHERE {O.d2('m', 'q')} >= m.most"


def sites_frame(spark: SparkSession, sites) -> DataFrame:
    return spark.createDataFrame(sites, "pid long, x long, y long")


CUST, ORDERS, SUPP, PART, CLUST = (points_sql(n) for n in ("PT_CUST", "PT_ORDERS", "QG_SUPP", "PT_PART", "PT_CLUST"))
MONO_CUST, MONO_ORDERS = O.mono(CUST, SITES), O.mono(ORDERS, SITES)

# ---- definitions ----


@register(O.owners(ORDERS, SUPP))
def furthest_neighbor(spark, sf):
    return W.furthest(load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "QG_SUPP"))


@register(f"SELECT p.pid, q.qid, {O.d2('p', 'q')} AS d2, round(sqrt({O.d2('p', 'q')}), 4) AS dist FROM ({CUST}) p, {O.values(SITES)} q(qid, x, y)")
def dist_expr(spark, sf):
    p, q = load_points(spark, sf, "PT_CUST"), sites_frame(spark, SITES).select(F.col("pid").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    d = C.d2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy"))
    return p.crossJoin(F.broadcast(q)).select("pid", "qid", d.alias("d2"), F.round(F.sqrt(d), 4).alias("dist"))


@register(f"WITH h AS (SELECT pid, x, y FROM {O.hull(SUPP)} t) SELECT q.pid AS owner, r.pid AS rival, 2 * (q.x - r.x) AS a, 2 * (q.y - r.y) AS b, q.x * q.x + q.y * q.y - r.x * r.x - r.y * r.y AS c FROM h q JOIN h r ON q.pid <> r.pid")
def cell_constraints(spark, sf):
    ring = H.collect_hull(load_points(spark, sf, "QG_SUPP"))
    rows = [(q.pid, r.pid, *half_plane(q, r)) for q in ring for r in ring if q != r]
    return spark.createDataFrame(rows, "owner long, rival long, a long, b long, c long")


@register(f"SELECT pid AS owner FROM {O.hull(SUPP)} t")
def far_diagram(spark, sf):
    """One non-empty cell a corner: its owner, half-planes and box."""
    return W.far_diagram(load_points(spark, sf, "QG_SUPP")).select("owner")


@register(f"WITH c AS {O.planes((0, 0), f'SELECT pid, x, y FROM {O.hull(SUPP)} h')} SELECT p.pid, bool_and(c.a * p.x + c.b * p.y <= c.c) AS inside FROM ({CUST}) p, c GROUP BY p.pid")
def point_in_cell(spark, sf):
    ring = H.collect_hull(load_points(spark, sf, "QG_SUPP"))
    return load_points(spark, sf, "PT_CUST").select("pid", C.in_planes([half_plane((0, 0), c) for c in ring if (c.x, c.y) != (0, 0)]).alias("inside"))


@register(f"WITH e AS (SELECT * FROM {O.ring(O.hull(SUPP))} t) SELECT p.pid, CASE WHEN min((e.nx - e.x) * (p.y - e.y) - (e.ny - e.y) * (p.x - e.x)) < 0 THEN -1 WHEN min((e.nx - e.x) * (p.y - e.y) - (e.ny - e.y) * (p.x - e.x)) > 0 THEN 1 ELSE 0 END AS side FROM ({CUST}) p, e GROUP BY p.pid")
def point_in_hull(spark, sf):
    return load_points(spark, sf, "PT_CUST").select("pid", C.hull_side(H.collect_hull(load_points(spark, sf, "QG_SUPP"))).alias("side"))


_FAR = (-20_000, 50_000)


@register(f"""WITH b AS {O.boxes(CUST)} SELECT page_id, greatest(xmin - (-20000), 0, -20000 - xmax) * greatest(xmin - (-20000), 0, -20000 - xmax) + greatest(ymin - 50000, 0, 50000 - ymax) * greatest(ymin - 50000, 0, 50000 - ymax) AS d_min,
greatest(abs(-20000 - xmin), abs(-20000 - xmax)) ** 2 + greatest(abs(50000 - ymin), abs(50000 - ymax)) ** 2 AS d_max,
least(least(abs(-20000 - xmin), abs(-20000 - xmax)) ** 2 + greatest(abs(50000 - ymin), abs(50000 - ymax)) ** 2, least(abs(50000 - ymin), abs(50000 - ymax)) ** 2 + greatest(abs(-20000 - xmin), abs(-20000 - xmax)) ** 2) AS d_minmax FROM b""".replace("d_max", "d_max"))
def mbr_dists(spark, sf):
    index = G.index_of(G.pack(load_points(spark, sf, "PT_CUST")))
    rows = [(i, *map(float, box_distances(_FAR, b))) for i, b in index.boxes.items()]
    out = spark.createDataFrame(rows, "page_id long, d_min double, d_max double, d_minmax double")
    return out.withColumn("d_min", F.col("d_min").cast("long"))


_SEGMENT = (Pt(0, 50_000), Pt(SIDE, 60_000))
_OFF = "(100000 * (y - 50000) - 10000 * x)"


@register(f"""WITH b AS {O.boxes(CUST)}, c AS (SELECT page_id, 100000 * (ymin - 50000) - 10000 * xmin AS ll, 100000 * (ymax - 50000) - 10000 * xmin AS lh, 100000 * (ymin - 50000) - 10000 * xmax AS hl, 100000 * (ymax - 50000) - 10000 * xmax AS hh FROM b)
SELECT page_id, greatest(least(ll, lh), least(hl, hh), least(ll, hl), least(lh, hh)) AS low, greatest(ll, lh, hl, hh) AS high FROM c""")
def mbr_offset_bounds(spark, sf):
    index = G.index_of(G.pack(load_points(spark, sf, "PT_CUST")))
    return spark.createDataFrame([(i, *box_offsets(*_SEGMENT, 1, b)) for i, b in index.boxes.items()], "page_id long, low long, high long")


_K = 20
_KERNEL_ORDERS = O.kernel(ORDERS, _K)


def _hull_and_kernel(spark, sf):
    p = load_points(spark, sf, "PT_ORDERS")
    return H.collect_hull(p), H.kernel_hull(p, _K)


@register(f"WITH a AS (SELECT * FROM {O.hull(ORDERS)} t), b AS (SELECT * FROM {_KERNEL_ORDERS} t), m AS (SELECT a.pid, min({O.d2('a', 'b')}) AS d FROM a, b GROUP BY a.pid) SELECT round(sqrt(max(d)), 3) AS hausdorff FROM m")
def hausdorff_vertices(spark, sf):
    outer, inner = _hull_and_kernel(spark, sf)
    a, b = H.hull_frame(spark, outer).alias("a"), H.hull_frame(spark, inner).alias("b")
    m = a.crossJoin(F.broadcast(b)).groupBy("a.pid").agg(F.min(C.d2(F.col("a.x"), F.col("a.y"), F.col("b.x"), F.col("b.y"))).alias("d"))
    return m.agg(F.round(F.sqrt(F.max("d")), 3).alias("hausdorff"))


@register(O.edge_error(O.hull(ORDERS), _KERNEL_ORDERS))
def hausdorff_edges(spark, sf):
    return spark.createDataFrame([(round(edge_error(*_hull_and_kernel(spark, sf)), 3),)], "hausdorff double")


# ---- page index ----


@register(f"SELECT page_id, slab, pid, x, y FROM {O.packed(ORDERS)} t")
def pack_pages(spark, sf):
    return G.pack(load_points(spark, sf, "PT_ORDERS"))


@register(f"""WITH b AS {O.boxes(ORDERS)} SELECT page_id, parent_id, 0 AS level, xmin, ymin, xmax, ymax, n_points FROM b
UNION ALL SELECT parent_id, -1, 1, min(xmin), min(ymin), max(xmax), max(ymax), sum(n_points)::BIGINT FROM b GROUP BY parent_id""")
def page_directory(spark, sf):
    return G.directory(G.pack(load_points(spark, sf, "PT_ORDERS")))


def _orders_cell(spark, sf):
    p = load_points(spark, sf, "PT_ORDERS")
    return p, W.mono_cell(H.collect_hull(p), (0, 0))


_ONE = O.mono(ORDERS, [(1, 0, 0)])


@register(f"SELECT pid FROM ({_ONE}) t")
def cell_range_query(spark, sf):
    p, cell = _orders_cell(spark, sf)
    return G.cell_scan(G.index_of(G.pack(p)), cell)


@register(f"SELECT pid FROM ({_ONE}) t")
def cell_filter_scan(spark, sf):
    """No index: the cell's box goes to the stored column, where Parquet statistics can skip row groups."""
    _, cell = _orders_cell(spark, sf)
    if cell.empty:
        return W.none_of(load_points(spark, sf, "PT_ORDERS"))
    x0, _, x1, _ = cell.box
    low, high = x0 * 500 / 100 - 1, (x1 + 1) * 500 / 100 + 1
    sql = points_sql("PT_ORDERS", duck=False) + f" AND o_totalprice BETWEEN {low}D AND {high}D"
    return W.inside(run_sql(spark, sf, sql), cell)


@register(f"SELECT count(*) AS n FROM ({_ONE}) t")
def cell_count(spark, sf):
    p, cell = _orders_cell(spark, sf)
    return G.cell_count(G.pack(p), cell)


@register(f"WITH b AS {O.boxes(CUST)}, c AS {O.planes((0, 0), f'SELECT pid, x, y FROM {O.hull(SUPP)} h')} SELECT page_id, bool_and(a * (CASE WHEN a > 0 THEN xmax ELSE xmin END) + b * (CASE WHEN b > 0 THEN ymax ELSE ymin END) <= c) AS covered FROM b, c GROUP BY page_id HAVING bool_and(a * (CASE WHEN a > 0 THEN xmin ELSE xmax END) + b * (CASE WHEN b > 0 THEN ymin ELSE ymax END) <= c)".replace("FROM b, c", "FROM b AS bx, c AS cc").replace("a * (CASE WHEN a", "cc.a * (CASE WHEN cc.a").replace("+ b * (CASE WHEN b >", "+ cc.b * (CASE WHEN cc.b >").replace("<= c)", "<= cc.c)"))
def page_hits(spark, sf):
    ring = H.collect_hull(load_points(spark, sf, "QG_SUPP"))
    return G.page_hits(G.pack(load_points(spark, sf, "PT_CUST")), [half_plane((0, 0), c) for c in ring if (c.x, c.y) != (0, 0)])


_UPDATES = "SELECT 1 AS seq, 'delete' AS op, pid, x, y FROM ({p}) t WHERE pid % 10 = 3 UNION ALL SELECT 2, 'insert', pid + 1000000, y, x FROM ({p}) t WHERE pid % 10 = 7"


@register(f"SELECT pid, x, y FROM ({CUST}) t WHERE pid % 10 <> 3 UNION ALL SELECT pid + 1000000, y, x FROM ({CUST}) t WHERE pid % 10 = 7")
def apply_updates(spark, sf):
    pages = G.pack(load_points(spark, sf, "PT_CUST"))
    return G.apply_updates(pages, run_sql(spark, sf, _UPDATES.format(p=points_sql("PT_CUST", duck=False)))).select("pid", "x", "y")


# ---- one colour ----


@register(MONO_CUST)
def mono_brute(spark, sf):
    p = load_points(spark, sf, "PT_CUST")
    return at_sites(lambda q: W.mono_brute(p, q))


@register(MONO_CUST)
def mono_brute_early(spark, sf):
    p = load_points(spark, sf, "PT_CUST")
    return at_sites(lambda q: W.mono_brute_early(p, q))


@register(MONO_CUST)
def mono_scan_cell(spark, sf):
    p = load_points(spark, sf, "PT_CUST")
    return at_sites(lambda q: W.mono_scan_cell(p, q))


@register(MONO_CUST)
def mono_progressive(spark, sf):
    index = G.index_of(G.pack(load_points(spark, sf, "PT_CUST"), 60).persist())
    return G.progressive_many(index, SITES, defer="all")[0]


@register(O.mono(CUST, [(3, 50_000, 50_000)]))
def mono_progressive_empty(spark, sf):
    index = G.index_of(G.pack(load_points(spark, sf, "PT_CUST"), 60).persist())
    return G.progressive_many(index, [(3, 50_000, 50_000)])[0]


@register(MONO_CUST)
def progressive_bounded(spark, sf):
    index = G.index_of(G.pack(load_points(spark, sf, "PT_CUST"), 60).persist())
    return G.progressive_many(index, SITES)[0]


@register(f"SELECT o.o AS page_order, t.* FROM ({O.mono(CUST, SITES[:2])}) t, (VALUES ('max'), ('min'), ('minmax')) o(o)")
def progressive_orders(spark, sf):
    index = G.index_of(G.pack(load_points(spark, sf, "PT_CUST"), 60).persist())
    return union([G.progressive_many(index, SITES[:2], order=o)[0].select(F.lit(o).alias("page_order"), "qid", "pid") for o in ("max", "min", "minmax")])


@register(O.mono(f"SELECT pid, x, y FROM ({CUST}) t WHERE pid % 10 <> 3 UNION ALL SELECT pid + 1000000, y, x FROM ({CUST}) t WHERE pid % 10 = 7", SITES[:2]))
def progressive_after_update(spark, sf):
    pages = G.pack(load_points(spark, sf, "PT_CUST"), 60)
    after = G.apply_updates(pages, run_sql(spark, sf, _UPDATES.format(p=points_sql("PT_CUST", duck=False)))).persist()
    index = G.index_of(after)
    return G.progressive_many(index, SITES[:2])[0]


@register(MONO_ORDERS)
def mono_hull_cell(spark, sf):
    p = load_points(spark, sf, "PT_ORDERS")
    ring = H.collect_hull(p)
    return at_sites(lambda q: W.mono_hull_cell(p, q, ring))


@register(MONO_ORDERS)
def mono_hull_cell_static(spark, sf):
    """The hull is stored once and read again for later queries."""
    p = load_points(spark, sf, "PT_ORDERS")
    stored = H.hull_frame(spark, H.collect_hull(p))
    ring = [Pt(r.x, r.y, r.pid) for r in stored.orderBy("seq").collect()]
    return at_sites(lambda q: W.mono_hull_cell(p, q, ring))


@register(O.mono(ORDERS, [(3, 50_000, 50_000)]))
def mono_inside_empty(spark, sf):
    p = load_points(spark, sf, "PT_ORDERS")
    return at_sites(lambda q: W.mono_hull_cell(p, q), [(3, 50_000, 50_000)])


@register(f"WITH p AS ({CUST}), m AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'r')}) AS most FROM p, p r GROUP BY p.pid, p.x, p.y) SELECT q.pid AS qid, m.pid FROM (SELECT * FROM {O.hull(CUST)} t) q, m WHERE {O.d2('m', 'q')} >= m.most")
def mono_member_query(spark, sf):
    """The query point is a corner of P itself."""
    p = load_points(spark, sf, "PT_CUST")
    ring = H.collect_hull(p)
    return at_sites(lambda q: W.mono_hull_cell(p, q, ring), [(c.pid, c.x, c.y) for c in ring])


@register(f"SELECT *, true AS exact FROM ({MONO_CUST}) t")
def mono_policy(spark, sf):
    p = load_points(spark, sf, "PT_CUST")
    return flagged_at_sites(lambda q: W.mono_policy(p, q))


@register(f"SELECT *, true AS exact FROM ({MONO_CUST}) t")
def mono_policy_progressive(spark, sf):
    """A hull over its limit (two corners here): the progressive search answers, exactly."""
    p = load_points(spark, sf, "PT_CUST")
    index = G.index_of(G.pack(p, mode="range").persist())
    return flagged_at_sites(lambda q: W.mono_policy(p, q, limit=2, index=index))


@register(f"SELECT t.*, false AS exact FROM ({_kernel_mono(CUST, 20)}) t")
def mono_policy_kernel(spark, sf):
    """The same with a kernel hull, on request and flagged."""
    p = load_points(spark, sf, "PT_CUST")
    return flagged_at_sites(lambda q: W.mono_policy(p, q, limit=2, policy="kernel", k=20), SITES[:2])


@register(f"WITH k AS (SELECT pid, x, y FROM {_KERNEL_ORDERS} t), p AS ({ORDERS}), q(qid, x, y) AS {O.values(SITES[:2])}, m AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'k')}) AS most FROM p, k GROUP BY p.pid, p.x, p.y) SELECT q.qid, m.pid FROM q, m WHERE {O.d2('m', 'q')} >= m.most")
def mono_hull_cell_approx(spark, sf):
    p = load_points(spark, sf, "PT_ORDERS")
    return at_sites(lambda q: W.mono_hull_cell_approx(p, q, _K), SITES[:2])


@register(O.mono(CUST, SITES + [(100 + i, x, y) for i, x, y in query_points(40)]))
def mono_batch(spark, sf):
    p = load_points(spark, sf, "PT_CUST")
    sites = sites_frame(spark, SITES + [(100 + i, x, y) for i, x, y in query_points(40)])
    return W.mono_batch(p, sites, H.collect_hull(p))


@register(O.owners(CUST, CUST))
def mono_self_owned(spark, sf):
    """Every point's furthest other point: owners are corners, so each point meets the corners alone."""
    p = load_points(spark, sf, "PT_CUST")
    return W.assign_owner(p, H.collect_hull(p))


@register(f"SELECT t.owner FROM ({O.owners(CUST, CUST)}) t WHERE t.owner NOT IN (SELECT pid FROM {O.hull(CUST)} h) GROUP BY t.owner")
def owners_are_corners(spark, sf):
    """Owners that are no corner: there are none."""
    p = load_points(spark, sf, "PT_CUST")
    corners = H.hull_frame(spark, H.collect_hull(p)).select(F.col("pid").alias("owner"))
    return W.furthest(p, p).select("owner").distinct().join(F.broadcast(corners), "owner", "left_anti")


_BY_NATION = "SELECT c_nationkey AS grp, t.pid, t.x, t.y FROM ({p}) t JOIN customer ON c_custkey = t.pid"
_CUST2 = "SELECT CAST(c_custkey AS BIGINT) AS pid, CAST(round(c_acctbal * 100) AS BIGINT) AS x, c_custkey * 7919 % 100000 AS y, CAST(c_nationkey AS BIGINT) AS grp FROM customer"


@register(f"WITH p AS ({_CUST2}), m AS (SELECT p.grp, p.pid, p.x, p.y, max({O.d2('p', 'r')}) AS most FROM p JOIN p r ON p.grp = r.grp GROUP BY p.grp, p.pid, p.x, p.y) SELECT grp, pid FROM m WHERE (x - 2000000) * (x - 2000000) + y * y >= most")
def mono_by_group(spark, sf):
    return W.mono_by_group(run_sql(spark, sf, _CUST2), "grp", (2_000_000, 0))


# ---- hulls ----


def _corners(spark, ring):
    return H.points_frame(spark, ring)


def _hull_sql(src: str) -> str:
    return f"SELECT pid, x, y FROM {O.hull(src)} t"


@register(_hull_sql(ORDERS))
def hull(spark, sf):
    return _corners(spark, H.collect_hull(load_points(spark, sf, "PT_ORDERS")))


@register(_hull_sql(CUST))
def hull_line_extremes(spark, sf):
    return _corners(spark, H.collect_hull(H.line_extremes(load_points(spark, sf, "PT_CUST"))))


@register(_hull_sql(CUST))
def hull_direction_filter(spark, sf):
    return _corners(spark, H.collect_hull(H.direction_filter(load_points(spark, sf, "PT_CUST"))))


@register(_hull_sql(CLUST))
def hull_far_first(spark, sf):
    return _corners(spark, G.hull_pages(G.index_of(G.pack(load_points(spark, sf, "PT_CLUST"), 60).persist()), "far")[0])


@register(_hull_sql(CLUST))
def hull_depth_first(spark, sf):
    return _corners(spark, G.hull_pages(G.index_of(G.pack(load_points(spark, sf, "PT_CLUST"), 60).persist()), "depth")[0])


@register(f"SELECT pid, x, y FROM {_KERNEL_ORDERS} t")
def kernel_hull(spark, sf):
    return _corners(spark, H.kernel_hull(load_points(spark, sf, "PT_ORDERS"), _K))


_SIZES = (5, 10, 20, 40)


@register(" UNION ALL ".join(f"SELECT {k} AS k, (SELECT count(*) FROM {O.kernel(ORDERS, k)} t) AS corners, (SELECT hausdorff FROM ({O.edge_error(O.hull(ORDERS), O.kernel(ORDERS, k))}) e) AS edge_error" for k in _SIZES))
def kernel_sizes(spark, sf):
    """Corners and edge errors of kernels by the size asked for."""
    p = load_points(spark, sf, "PT_ORDERS")
    exact = H.collect_hull(p)
    rows = [(k, len(kernel), round(edge_error(exact, kernel), 3)) for k in _SIZES for kernel in [H.kernel_hull(p, k)]]
    return spark.createDataFrame(rows, "k int, corners long, edge_error double")


def _direction_sql(src: str, n: int) -> str:
    import math

    unit = ", ".join(f"({i}, {round(1000 * math.cos(2 * math.pi * i / n))}, {round(1000 * math.sin(2 * math.pi * i / n))})" for i in range(n))
    far = f"SELECT DISTINCT n.pid, n.x, n.y FROM (SELECT u.i, arg_max({{'pid': p.pid, 'x': p.x, 'y': p.y}}, (p.x * u.a + p.y * u.b, -p.x, -p.y, -p.pid)) AS n FROM ({src}) p, (VALUES {unit}) u(i, a, b) GROUP BY u.i)"
    return f"SELECT pid, x, y FROM {O.hull(far)} t"


@register(_direction_sql(ORDERS, 12))
def kernel_direction(spark, sf):
    return _corners(spark, H.direction_hull(load_points(spark, sf, "PT_ORDERS"), 12))


_IN, _OUT = (900_001, 50_000, 50_000), (900_002, 130_000, 140_000)


def _plus(src: str, p) -> str:
    return f"SELECT pid, x, y FROM ({src}) b UNION ALL SELECT {p[0]}, {p[1]}, {p[2]}"


@register(_hull_sql(_plus(CUST, _IN)))
def delta_insert_inside(spark, sf):
    return _corners(spark, G.hull_delta(H.collect_hull(load_points(spark, sf, "PT_CUST")), "insert", Pt(*_IN[1:], _IN[0])))


@register(_hull_sql(_plus(CUST, _OUT)))
def delta_insert_outside(spark, sf):
    return _corners(spark, G.hull_delta(H.collect_hull(load_points(spark, sf, "PT_CUST")), "insert", Pt(*_OUT[1:], _OUT[0])))


def _indexed(spark, sf, name="PT_CUST"):
    p = load_points(spark, sf, name)
    return H.collect_hull(p), G.index_of(G.pack(p, 60).persist())


@register(_hull_sql(f"SELECT * FROM ({CUST}) b WHERE pid <> (SELECT min(pid) FROM ({CUST}) c WHERE pid NOT IN (SELECT pid FROM {O.hull(CUST)} h))"))
def delta_delete_inside(spark, sf):
    ring, index = _indexed(spark, sf)
    rest = index.pages.where(~F.col("pid").isin([c.pid for c in ring])).orderBy("pid").first()
    return _corners(spark, G.hull_delta(ring, "delete", Pt(rest.x, rest.y, rest.pid), index))


_LOWEST = f"(SELECT pid FROM {O.hull(CUST)} h ORDER BY x, y LIMIT 1)"


@register(_hull_sql(f"SELECT * FROM ({CUST}) b WHERE pid <> {_LOWEST}"))
def delta_delete_corner(spark, sf):
    ring, index = _indexed(spark, sf)
    return _corners(spark, G.hull_delta(ring, "delete", ring[0], index))


@register(_hull_sql(f"SELECT * FROM ({CUST}) b WHERE pid <> {_LOWEST}"))
def delta_delete_triangle(spark, sf):
    ring, index = _indexed(spark, sf)
    return _corners(spark, G.hull_delta(ring, "delete", ring[0], index, how="triangle"))


def _each_sql(src: str) -> str:
    gone = f"SELECT h.pid AS gone, p.pid, p.x, p.y FROM {O.hull(src)} h JOIN ({src}) p ON p.pid <> h.pid"
    return f"SELECT key AS gone, pid, x, y FROM {O.hull(gone, 'gone')} t"


@register(_each_sql(CLUST))
def delete_each_corner(spark, sf):
    """Every corner deleted in turn, always from the first state: the new corners."""
    ring, index = _indexed(spark, sf, "PT_CLUST")
    return spark.createDataFrame([(c[0], p.pid, p.x, p.y) for c in G.delete_corners(ring, ring, index).items() for p in c[1]], "gone long, pid long, x long, y long")


_PROBE = f"SELECT pid, x, y FROM ({CUST}) t WHERE {_OFF} > 0 ORDER BY {_OFF} DESC, 100000 * x + 10000 * y DESC, pid LIMIT 1"


@register(_PROBE)
def far_vertex(spark, sf):
    _, index = _indexed(spark, sf)
    return _corners(spark, [p for p in G.far_vertices(index, [_SEGMENT], Pt(50_000, SIDE), set(), prune=False) if p])


@register(_PROBE)
def far_vertex_pruned(spark, sf):
    _, index = _indexed(spark, sf)
    return _corners(spark, [p for p in G.far_vertices(index, [_SEGMENT], Pt(50_000, SIDE), set()) if p])


@register(_hull_sql(f"SELECT pid, x, y FROM ({CUST}) t WHERE pid % 10 <> 3 UNION ALL SELECT pid + 1000000, y, x FROM ({CUST}) t WHERE pid % 10 = 7"))
def hull_apply_batch(spark, sf):
    p = load_points(spark, sf, "PT_CUST")
    updates = run_sql(spark, sf, _UPDATES.format(p=points_sql("PT_CUST", duck=False)))
    after = G.apply_updates(G.pack(p), updates)
    inserted = H.collect_hull(updates.where("op = 'insert'"))
    ring = H.collect_hull(p)
    gone = {r.pid for r in updates.where(F.col("pid").isin([c.pid for c in ring])).select("pid").collect()}
    return _corners(spark, G.hull_apply(ring, after, inserted, gone))


_SHORN = f"SELECT t.* FROM ({CUST}) t WHERE pid NOT IN (SELECT pid FROM (SELECT pid, row_number() OVER (ORDER BY atan2(y - 50000, x - 50000), pid) AS k, count(*) OVER () AS n FROM {O.hull(CUST)} h) u WHERE 2 * k <= n)"


@register(f"SELECT pid, x, y FROM {O.hull(_SHORN)} t")
def hull_apply_runs(spark, sf):
    """Half of the corners, neighbours by angle, go in one batch: a run that the pages beyond it close."""
    p = load_points(spark, sf, "PT_CUST")
    ring = H.collect_hull(p)
    turned = sorted(ring, key=lambda c: (math.atan2(c.y - 50_000, c.x - 50_000), c.pid))
    return _corners(spark, G.hull_apply(ring, None, [], {c.pid for c in turned[: len(turned) // 2]}, G.index_of(G.pack(p))))


# ---- two colours ----

BI = O.bi(ORDERS, SUPP)


def _bi(spark, sf):
    return load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "QG_SUPP")


def _sites(ring):
    return [(c.pid, c.x, c.y) for c in ring]


_CORNERS = f"g.pid IN (SELECT pid FROM {O.hull(SUPP)} h)"


@register(O.bi(ORDERS, SUPP, _CORNERS))
def bi_brute(spark, sf):
    p, g = _bi(spark, sf)
    return at_sites(lambda q: W.bi_brute(p, g, q), _sites(H.collect_hull(g)))


@register(O.bi(CUST, SUPP, _CORNERS))
def bi_brute_disk(spark, sf):
    p, g = load_points(spark, sf, "PT_CUST"), load_points(spark, sf, "QG_SUPP")
    return at_sites(lambda q: W.bi_brute(p, g, q, in_memory=False), _sites(H.collect_hull(g)))


@register(BI)
def bi_cell(spark, sf):
    p, g = _bi(spark, sf)
    ring = H.collect_hull(g)
    return at_sites(lambda q: W.bi_cell(p, q, ring), [(c.pid, c.x, c.y) for c in ring])


@register(O.bi(ORDERS, SUPP, f"g.pid IN (SELECT pid FROM ({SUPP}) s WHERE pid NOT IN (SELECT pid FROM {O.hull(SUPP)} h))"))
def bi_inside_empty(spark, sf):
    """Members that are no corner own nothing (but for twins of corners): all of them asked in one pass."""
    p, g = _bi(spark, sf)
    ring = H.collect_hull(g)
    return W.box_join(p, W.corner_cells(g.where(~F.col("pid").isin([c.pid for c in ring])), ring))


@register(f"WITH h AS (SELECT pid, x, y FROM {O.hull(SUPP)} t), p AS ({ORDERS}), g AS ({SUPP}), a AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'h')}) AS by_corners FROM p, h GROUP BY ALL), b AS (SELECT p.pid, max({O.d2('p', 'g')}) AS by_members FROM p, g GROUP BY p.pid) SELECT h.pid AS qid, count(*) FILTER ({O.d2('a', 'h')} >= by_corners) AS n_corners, count(*) FILTER ({O.d2('a', 'h')} >= by_members) AS n_members, count(*) FILTER (({O.d2('a', 'h')} >= by_corners) <> ({O.d2('a', 'h')} >= by_members)) AS n_differing FROM h, a JOIN b ON a.pid = b.pid GROUP BY h.pid")
def bi_cell_equals_full(spark, sf):
    """For every corner, what its cell from the corners and its cell from all members own, and on how many points they differ."""
    p, g = _bi(spark, sf)
    ring, rows = H.collect_hull(g), []
    for q in ring:
        a, b = W.bi_cell(p, q, ring).select("pid", F.lit(1).alias("a")), W.inside(p, W.scanned_cell(g, q)).select("pid", F.lit(1).alias("b"))
        rows.append(a.join(b, "pid", "full").agg(F.lit(q.pid).cast("long").alias("qid"), F.count("a").alias("n_corners"), F.count("b").alias("n_members"), F.count_if(F.col("a").isNull() | F.col("b").isNull()).alias("n_differing")))
    return union(rows)


_BIG = points_sql("PT_PART")


@register(O.bi(CUST, _BIG, f"g.pid IN (SELECT pid FROM {O.hull(_BIG)} h)"))
def bi_cell_disk(spark, sf):
    """A larger group: its hull comes from a distributed scan, the group is never broadcast."""
    p, g = load_points(spark, sf, "PT_CUST"), load_points(spark, sf, "PT_PART")
    ring = H.collect_hull(g)
    return at_sites(lambda q: W.bi_cell(p, q, ring), _sites(ring))


@register(BI)
def bi_pick_any(spark, sf):
    """Any member may be asked: those that are no corner need no scan, the others are cells of one join."""
    p, g = _bi(spark, sf)
    ring = H.collect_hull(g)
    return W.box_join(p, W.corner_cells(g, ring))


@register(O.bi(ORDERS, SUPP, _CORNERS))
def bi_pick_corner(spark, sf):
    p, g = _bi(spark, sf)
    ring = H.collect_hull(g)
    return at_sites(lambda q: W.bi_cell(p, q, ring), _sites(ring))


@register(f"SELECT t.*, true AS exact FROM ({O.bi(CUST, SUPP, _CORNERS)}) t")
def bi_policy(spark, sf):
    p, g = load_points(spark, sf, "PT_CUST"), load_points(spark, sf, "QG_SUPP")
    return flagged_at_sites(lambda q: W.bi_cell_of(p, g, q), _sites(H.collect_hull(g)))


@register(f"SELECT t.*, true AS exact FROM ({O.bi(CUST, SUPP, _CORNERS)}) t")
def bi_policy_scan(spark, sf):
    """A hull over its limit (two corners here): each cell comes from one scan of the group, exactly."""
    p, g = load_points(spark, sf, "PT_CUST"), load_points(spark, sf, "QG_SUPP")
    return flagged_at_sites(lambda q: W.bi_cell_of(p, g, q, limit=2), _sites(H.collect_hull(g)))


def _approx_sql(src: str, group: str, sites, k: int = _K) -> str:
    return f"""WITH k AS (SELECT pid, x, y FROM {O.kernel(group, k)} t), p AS ({src}), q(qid, x, y) AS {O.values(sites)},
n AS (SELECT qid, arg_min(k.x, ({O.d2('k', 'q')}, k.pid)) AS x, arg_min(k.y, ({O.d2('k', 'q')}, k.pid)) AS y FROM q, k GROUP BY qid),
m AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'k')}) AS most FROM p, k GROUP BY p.pid, p.x, p.y)
SELECT n.qid, m.pid FROM n, m WHERE {O.d2('m', 'n')} >= m.most"""


@register(_approx_sql(ORDERS, _BIG, SITES[:2]))
def bi_cell_approx(spark, sf):
    p, g = load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "PT_PART")
    kernel = H.kernel_hull(g, _K)
    return at_sites(lambda q: W.bi_cell_approx(p, q, kernel, 0.01, "eps"), SITES[:2])


@register(_approx_sql(ORDERS, _BIG, [SITES[1], SITES[4]]))
def bi_approx_strict(spark, sf):
    p, g = load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "PT_PART")
    kernel = H.kernel_hull(g, _K)
    return at_sites(lambda q: W.bi_cell_approx(p, q, kernel), [SITES[1], SITES[4], SITES[2]])


_QUALITY = f"""WITH h AS (SELECT pid, x, y FROM {O.hull(_BIG)} t), c AS (SELECT * FROM h ORDER BY pid LIMIT 1), p AS ({ORDERS}), k AS (SELECT pid, x, y FROM {O.kernel(_BIG, _K)} t),
n AS (SELECT arg_min(k.x, ({O.d2('k', 'c')}, k.pid)) AS x, arg_min(k.y, ({O.d2('k', 'c')}, k.pid)) AS y FROM c, k),
e AS (SELECT p.pid FROM p, c WHERE {O.d2('p', 'c')} >= (SELECT max({O.d2('p', 'h')}) FROM h)),
a AS (SELECT p.pid FROM p, n WHERE {O.d2('p', 'n')} >= (SELECT max({O.d2('p', 'k')}) FROM k)),
j AS (SELECT count(e.pid) AS n_exact, count(a.pid) AS n_approx, count(*) FILTER (e.pid IS NOT NULL AND a.pid IS NOT NULL) AS n_both, count(*) AS n_any FROM e FULL JOIN a ON e.pid = a.pid)
SELECT n_exact, n_approx, n_both, round(CASE WHEN n_approx > 0 THEN n_both / n_approx ELSE 1.0::DOUBLE END, 6) AS precision, round(CASE WHEN n_exact > 0 THEN n_both / n_exact ELSE 1.0::DOUBLE END, 6) AS recall, round(CASE WHEN n_any > 0 THEN n_both / n_any ELSE 1.0::DOUBLE END, 6) AS jaccard FROM j"""


@register(_QUALITY)
def approx_quality(spark, sf):
    p, g = load_points(spark, sf, "PT_ORDERS"), load_points(spark, sf, "PT_PART")
    ring = H.collect_hull(g)
    q = min(ring, key=lambda c: c.pid)
    return W.answer_quality(W.bi_cell(p, q, ring), W.bi_cell_approx(p, q, H.kernel_hull(g, _K)))


_CENSUS = f"SELECT g.pid AS qid, coalesce(c.n, 0)::BIGINT AS n_owned FROM ({SUPP}) g LEFT JOIN (SELECT qid, count(*) AS n FROM ({BI}) b GROUP BY qid) c ON c.qid = g.pid"


@register(_CENSUS)
def bi_census(spark, sf):
    return W.census(*_bi(spark, sf))


@register(f"SELECT g.pid AS qid, count(o.pid) AS n_owned FROM ({SUPP}) g LEFT JOIN ({O.owners(ORDERS, SUPP)}) o ON o.owner = g.pid GROUP BY g.pid")
def bi_census_lowest(spark, sf):
    return W.census(*_bi(spark, sf), ties="lowest_id")


@register(f"SELECT count(*) AS n FROM ({ORDERS}) t")
def census_total(spark, sf):
    """With one owner a point the census sums to the number of points."""
    return W.census(*_bi(spark, sf), ties="lowest_id").agg(F.sum("n_owned").alias("n"))


@register(f"SELECT * FROM ({_CENSUS}) t ORDER BY n_owned DESC, qid LIMIT 3")
def best_site(spark, sf):
    return W.best_site(*_bi(spark, sf), k=3)


@register(O.owners(ORDERS, SUPP))
def assign_owner(spark, sf):
    p, g = _bi(spark, sf)
    return W.assign_owner(p, H.collect_hull(g))


RATINGS = "SELECT o_custkey AS p, l_suppkey AS q, CAST(sum(round(l_discount * 100)) AS BIGINT) * 100 {div} count(*) AS dist FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey, l_suppkey"
_RATED = f"SELECT p, q, row_number() OVER (PARTITION BY p ORDER BY dist DESC, q) AS k FROM ({RATINGS.format(div='//')}) r"


def _ratings(spark, sf):
    return run_sql(spark, sf, RATINGS.format(div="DIV"))


@register(f"SELECT p AS pid FROM ({_RATED}) t WHERE k = 1 AND q = 7")
def rated_owned(spark, sf):
    return W.rated_owned(_ratings(spark, sf), 7)


@register(f"SELECT q AS qid, count(*) AS n_owned FROM ({_RATED}) t WHERE k = 1 GROUP BY q")
def rated_census(spark, sf):
    return W.rated_census(_ratings(spark, sf))


def _vectors(dims: int, duck: bool) -> str:
    one = "CAST(floor((CAST({e} AS DOUBLE) + 0.5) * 100000) AS BIGINT)"
    if duck:
        return f"SELECT vec_id AS pid, list_transform(embedding[1:{dims}], lambda e: {one.format(e='e')}) AS v FROM embeddings"
    return f"SELECT vec_id AS pid, transform(slice(embedding, 1, {dims}), e -> {one.format(e='e')}) AS v FROM embeddings"


def _metric_sql(metric: str, dims: int = 8) -> str:
    if metric == "cosine":
        dot = lambda a, b: f"list_sum(list_transform(generate_series(1, {dims}), lambda i: ({a}[i] - 50000) * ({b}[i] - 50000)))::DOUBLE"
        sizes = "(sqrt(p.n) * sqrt(g.n))"
        d = f"CASE WHEN {sizes} > 0 THEN 1.0::DOUBLE - {dot('p.v', 'g.v')} / {sizes} ELSE 1.0::DOUBLE END"
        return f"WITH p AS (SELECT pid, v, {dot('v', 'v')} AS n FROM ({_vectors(dims, True)}) t), g AS (SELECT * FROM p), f AS (SELECT p.pid, g.pid AS owner, row_number() OVER (PARTITION BY p.pid ORDER BY {d} DESC, g.pid) AS k FROM p, g) SELECT pid, owner FROM f WHERE k = 1"
    gap = "lambda i: abs(p.v[i] - g.v[i])" if metric != "l2" else "lambda i: (p.v[i] - g.v[i]) * (p.v[i] - g.v[i])"
    d = f"{'list_max' if metric == 'linf' else 'list_sum'}(list_transform(generate_series(1, {dims}), {gap}))"
    return f"WITH p AS ({_vectors(dims, True)}), g AS (SELECT * FROM p), f AS (SELECT p.pid, g.pid AS owner, row_number() OVER (PARTITION BY p.pid ORDER BY {d} DESC, g.pid) AS k FROM p, g) SELECT pid, owner FROM f WHERE k = 1"


def _metric(spark, sf, metric):
    v = run_sql(spark, sf, _vectors(8, False))
    return W.owned_metric(v, v, metric)


register(_metric_sql("l2"), "owned_dd")(lambda spark, sf: _metric(spark, sf, "l2"))
register(_metric_sql("l1"), "owned_l1")(lambda spark, sf: _metric(spark, sf, "l1"))
register(_metric_sql("linf"), "owned_linf")(lambda spark, sf: _metric(spark, sf, "linf"))


@register(_metric_sql("cosine"))
def owned_cosine(spark, sf):
    """The angle metric: vectors about the middle of their range."""
    v = run_sql(spark, sf, _vectors(8, False)).select("pid", F.transform("v", lambda e: e - 50_000).alias("v"))
    return W.owned_metric(v, v, "cosine")


@register(O.mono(points_sql("PT_EMB"), SITES[:3]))
def owned_subspace(spark, sf):
    """Any two columns or dimensions are a plane."""
    p = load_points(spark, sf, "PT_EMB")
    ring = H.collect_hull(p)
    return at_sites(lambda q: W.mono_hull_cell(p, q, ring), SITES[:3])


_GROUPS = "SELECT {g}::BIGINT AS gid, pid AS qid, x, y FROM ({s}) t"


def _batch_sql() -> str:
    parts = " UNION ALL ".join(_GROUPS.format(g=i, s=group_sql("PT_PART", a)) for i, a in enumerate((1, 3, 10)))
    return f"WITH g AS ({parts}), p AS ({CUST}), m AS (SELECT g.gid, p.pid, p.x, p.y, max({O.d2('p', 'g')}) AS most FROM p, g GROUP BY g.gid, p.pid, p.x, p.y) SELECT DISTINCT g.gid, m.pid FROM g JOIN m ON g.gid = m.gid WHERE {O.d2('m', 'g')} >= m.most"


@register(_batch_sql())
def bi_batch(spark, sf):
    groups = union([load_group(spark, sf, "PT_PART", a).select(F.lit(i).cast("long").alias("gid"), F.col("pid").alias("qid"), "x", "y", F.lit(True).alias("is_query")) for i, a in enumerate((1, 3, 10))])
    return W.bi_batch(load_points(spark, sf, "PT_CUST"), groups).distinct()


_DIMS = "SELECT t.pid, t.x, t.y, n_name, r_name FROM ({p}) t JOIN customer ON c_custkey = t.pid JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"
_OWNED_DIMS = f"SELECT o.owner AS qid, d.n_name, d.r_name FROM ({O.owners(CUST, SUPP)}) o JOIN ({_DIMS.format(p=CUST)}) d ON d.pid = o.pid"


def _dims(spark, sf):
    p = run_sql(spark, sf, _DIMS.format(p=points_sql("PT_CUST", duck=False)))
    ring = H.collect_hull(load_points(spark, sf, "QG_SUPP"))
    return W.assign_owner(p, ring, ("n_name", "r_name")).withColumnRenamed("owner", "qid")


register(f"SELECT r_name, qid, count(*) AS n_owned FROM ({_OWNED_DIMS}) t GROUP BY ROLLUP (r_name, qid)", "census_rollup")(lambda s, f: _dims(s, f).rollup("r_name", "qid").agg(F.count(F.lit(1)).alias("n_owned")))
register(f"SELECT r_name, qid, count(*) AS n_owned FROM ({_OWNED_DIMS}) t GROUP BY CUBE (r_name, qid)", "census_cube")(lambda s, f: _dims(s, f).cube("r_name", "qid").agg(F.count(F.lit(1)).alias("n_owned")))
register(f"SELECT r_name, n_name, qid, count(*) AS n_owned FROM ({_OWNED_DIMS}) t GROUP BY GROUPING SETS ((r_name), (n_name, qid))", "census_grouping_sets")(
    lambda s, f: _dims(s, f).groupingSets([["r_name"], ["n_name", "qid"]], "r_name", "n_name", "qid").agg(F.count(F.lit(1)).alias("n_owned"))
)
_REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
register("SELECT qid, " + ", ".join(f"count(*) FILTER (r_name = '{r}') AS \"{r.lower().replace(' ', '_')}\"" for r in _REGIONS) + f" FROM ({_OWNED_DIMS}) t GROUP BY qid", "census_pivot")(
    lambda s, f: _dims(s, f).groupBy("qid").pivot("r_name", list(_REGIONS)).count().select("qid", *(F.coalesce(F.col(f"`{r}`"), F.lit(0)).alias(r.lower().replace(" ", "_")) for r in _REGIONS))
)


@register(f"SELECT b.qid, count(*) AS n_owned FROM ({O.bi(CUST, SUPP)}) b JOIN customer ON c_custkey = b.pid WHERE c_mktsegment IN ('BUILDING', 'MACHINERY') GROUP BY b.qid")
def owned_filtered(spark, sf):
    """A filter on P comes first; competitors stay."""
    keep = table(spark, sf, "customer").where("c_mktsegment IN ('BUILDING', 'MACHINERY')").select(F.col("c_custkey").alias("pid"))
    p = load_points(spark, sf, "PT_CUST").join(keep, "pid", "left_semi")
    return W.census(p, load_points(spark, sf, "QG_SUPP")).where("n_owned > 0")


