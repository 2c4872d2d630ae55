"""Registered experiment workloads and measures, each beside its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from farcell.functions.exact import box_may_meet, edge_error, far_cell, half_plane
from farcell.operators import hull as H
from farcell.operators import owned as W
from farcell.operators import pages as G
from farcell.plans import meter as M
from farcell.plans import oracles as O
from farcell.plans.methods import CUST, ORDERS, SITES, SUPP, query_points, register, sites_frame, union
from farcell.sources.points import group_sql, load_group, load_points, points_sql

AREAS, SIZES = (1, 3, 5, 10), (100, 500, 1000, 2000)
SHAPES = ("PT_ORDERS", "PT_DOCS", "PT_CUSTAGG", "PT_CLUST", "PT_EVENTS")


def _shape_sql(name: str) -> str:
    return f"SELECT '{name}' AS point_set, count(*) AS n, count(DISTINCT x * 1000003 + y) AS n_places, round(corr(x, y), 6) AS corr FROM ({points_sql(name)}) t"


@register(" UNION ALL ".join(map(_shape_sql, SHAPES)))
def describe_sets(spark, sf):
    """Size, places and correlation of the distributions; one scan a set."""
    return union([load_points(spark, sf, n).agg(F.lit(n).alias("point_set"), F.count(F.lit(1)).alias("n"), F.countDistinct(F.expr("x * 1000003 + y")).alias("n_places"), F.round(F.corr("x", "y"), 6).alias("corr")) for n in SHAPES])


def _mono_workload(name: str, sites):
    """How many points of the whole set each site owns, by the batch method. In SQL rivals of PT_MAP are its corners, found by definition."""
    src = points_sql(name)
    rivals = f"SELECT pid, x, y FROM {O.hull(src)} h" if name == "PT_MAP" else "SELECT pid, x, y FROM p"
    sql = f"""WITH p AS ({src}), r AS ({rivals}), q(qid, x, y) AS {O.values(sites)}, m AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'r')}) AS most FROM p, r GROUP BY p.pid, p.x, p.y)
SELECT q.qid, count(m.pid) AS n_owned FROM q LEFT JOIN m ON {O.d2('m', 'q')} >= m.most GROUP BY q.qid"""
    return sql, lambda spark, sf: _owned_counts(spark, load_points(spark, sf, name), sites)


def _owned_counts(spark, p, sites):
    # places alone decide; ids of lineitem pass 64 bits on large tables and are not made
    p = p.select(F.lit(0).cast("long").alias("pid"), "x", "y")
    found = W.mono_batch(p, sites_frame(spark, sites), H.collect_hull(p)).groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    q = sites_frame(spark, sites).select(F.col("pid").alias("qid"))
    return q.join(found, "qid", "left").select("qid", F.coalesce("n", F.lit(0)).cast("long").alias("n_owned"))


_MONO_SITES = SITES + [(100 + i, x, y) for i, x, y in query_points(20)]
for _key, _name in (("w_mono_un", "PT_ORDERS"), ("w_mono_cluster", "PT_CLUST"), ("w_mono_map", "PT_MAP")):
    register(_mono_workload(_name, _MONO_SITES)[0], _key)(_mono_workload(_name, _MONO_SITES)[1])


def _ratio_sql(groups) -> str:
    parts = " UNION ALL ".join(f"SELECT {g} AS gid, pid, x, y FROM ({group_sql('PT_PART', a, n)}) t" for g, a, n in groups)
    return f"WITH s AS ({parts}), h AS (SELECT key AS gid, count(*) AS corners FROM {O.hull(parts, 'gid')} t GROUP BY key), z AS (SELECT gid, count(*) AS members FROM s GROUP BY gid) SELECT gid, members, corners, round(corners / members, 6) AS ratio FROM z JOIN h USING (gid)"


def _ratios(spark, sf, groups):
    rows = []
    for g, a, n in groups:
        q = load_group(spark, sf, "PT_PART", a, n)
        rows.append((g, q.count(), len(H.collect_hull(q))))
    return spark.createDataFrame([(g, m, c, round(c / m, 6)) for g, m, c in rows], "gid int, members long, corners long, ratio double")


_BY_AREA, _BY_SIZE = [(a, a, 1000) for a in AREAS], [(n, 3, n) for n in SIZES]
register(_ratio_sql(_BY_AREA), "w_ratio_area")(lambda spark, sf: _ratios(spark, sf, _BY_AREA))
register(_ratio_sql(_BY_SIZE), "w_ratio_size")(lambda spark, sf: _ratios(spark, sf, _BY_SIZE))
register(f"WITH t AS ({_ratio_sql(_BY_AREA)}) SELECT round(avg(ratio), 6) AS mean_ratio, round(quantile_cont(ratio, 0.05), 6) AS p05, round(quantile_cont(ratio, 0.95), 6) AS p95 FROM t", "hull_ratio")(
    lambda spark, sf: _ratios(spark, sf, _BY_AREA).agg(F.round(F.avg("ratio"), 6).alias("mean_ratio"), F.round(F.percentile("ratio", 0.05), 6).alias("p05"), F.round(F.percentile("ratio", 0.95), 6).alias("p95"))
)


def _bi_sql(groups, src: str) -> str:
    """groups: (gid, set, area, first ids); every member competes."""
    parts = " UNION ALL ".join(f"SELECT {g} AS gid, pid, x, y FROM ({group_sql(shape, a, n)}) t" for g, shape, a, n in groups)
    return f"""WITH s AS ({parts}), h AS (SELECT key AS gid, pid, x, y FROM {O.hull(parts, 'gid')} t), p AS ({src}), m AS (SELECT s.gid, p.pid, p.x, p.y, max({O.d2('p', 's')}) AS most FROM p, s GROUP BY s.gid, p.pid, p.x, p.y)
SELECT h.gid, h.pid AS qid, count(m.pid) AS n_owned FROM h LEFT JOIN m ON m.gid = h.gid AND {O.d2('m', 'h')} >= m.most GROUP BY h.gid, h.pid"""


def _bi_run(spark, sf, groups, name: str):
    """The corners of all groups asked in one pass over the points."""
    rings = {g: H.collect_hull(load_group(spark, sf, shape, a, n)) for g, shape, a, n in groups}
    cells, asked = W.group_cells(spark, rings)
    counts = W.box_join(load_points(spark, sf, name), cells).groupBy("qid").agg(F.count(F.lit(1)).alias("n")).withColumnRenamed("qid", "k")
    names = spark.createDataFrame([(k, g, q) for k, (g, q) in enumerate(asked)], "k long, gid int, qid long")
    return names.join(counts, "k", "left").select("gid", "qid", F.coalesce("n", F.lit(0)).cast("long").alias("n_owned"))


_MAP = points_sql("PT_MAP")
# uniform groups (gid below 100, from part) and correlated ones (above, from documents)
_AREA_GROUPS = [(a, "PT_PART", a, 1000) for a in AREAS] + [(100 + a, "PT_DOCS", a, 1000) for a in AREAS]
_SIZE_GROUPS = [(k, "PT_PART", 3, n) for k, n in enumerate(SIZES)] + [(100 + k, "PT_DOCS", 3, n) for k, n in enumerate(SIZES)]
register(_bi_sql(_AREA_GROUPS, _MAP), "w_bi_area")(lambda spark, sf: _bi_run(spark, sf, _AREA_GROUPS, "PT_MAP"))
register(_bi_sql(_SIZE_GROUPS, _MAP), "w_bi_size")(lambda spark, sf: _bi_run(spark, sf, _SIZE_GROUPS, "PT_MAP"))
register(_bi_sql([(1, "PT_DOCS", 3, 1000)], CUST), "w_bi_correlated")(lambda spark, sf: _bi_run(spark, sf, [(1, "PT_DOCS", 3, 1000)], "PT_CUST"))


def _grown_sql(copies: int, duck: bool = True) -> str:
    """A set copied with offsets on the lattice, ids kept apart."""
    series = f"(SELECT unnest(generate_series(0, {copies - 1})) AS i)" if duck else f"(SELECT id AS i FROM range({copies}))"
    return f"SELECT pid * 1000 + i AS pid, (x + i * 7919) % 100000 AS x, (y + i * 104729) % 100000 AS y FROM ({points_sql('PT_CLUST', duck)}) t, {series} c"


def _grown(spark, sf, copies: int):
    return load_points(spark, sf, "PT_CLUST").crossJoin(F.broadcast(spark.range(copies).withColumnRenamed("id", "i"))).selectExpr("pid * 1000 + i AS pid", "(x + i * 7919) % 100000 AS x", "(y + i * 104729) % 100000 AS y")


_COPIES = 4


@register(f"WITH p AS ({_grown_sql(_COPIES)}), q(qid, x, y) AS {O.values(SITES)}, m AS (SELECT s.pid, s.x, s.y, max({O.d2('s', 'r')}) AS most FROM p s, p r GROUP BY s.pid, s.x, s.y) SELECT q.qid, count(m.pid) AS n_owned FROM q LEFT JOIN m ON {O.d2('m', 'q')} >= m.most GROUP BY q.qid")
def w_scale_mono(spark, sf):
    return _owned_counts(spark, _grown(spark, sf, _COPIES), SITES)


@register(f"WITH g AS ({group_sql('PT_DOCS', 3, 1000)}), h AS (SELECT pid, x, y FROM {O.hull(group_sql('PT_DOCS', 3, 1000))} t), p AS ({_grown_sql(_COPIES)}), m AS (SELECT p.pid, p.x, p.y, max({O.d2('p', 'g')}) AS most FROM p, g GROUP BY p.pid, p.x, p.y) SELECT h.pid AS qid, count(m.pid) AS n_owned FROM h LEFT JOIN m ON {O.d2('m', 'h')} >= m.most GROUP BY h.pid")
def w_scale_bi(spark, sf):
    ring = H.collect_hull(load_group(spark, sf, "PT_DOCS", 3, 1000))
    return W.census(_grown(spark, sf, _COPIES), H.points_frame(spark, ring), ring)


_KERNELS = (10, 20, 40, 80)
_LARGE = group_sql("PT_PART", 3)


def _approx_quality_sql(k: int) -> str:
    """Exact and approximate answers of every corner of the large group, summed over the corners."""
    return f"""SELECT {k} AS k, (SELECT hausdorff FROM ({O.edge_error(O.hull(_LARGE), O.kernel(_LARGE, k))}) x) AS edge_error, t.* FROM (
WITH h AS (SELECT pid, x, y FROM {O.hull(_LARGE)} t), n AS (SELECT pid, x, y FROM {O.kernel(_LARGE, k)} t), p AS ({_MAP}),
s AS (SELECT h.pid, h.x, h.y, arg_min(n.x, ({O.d2('n', 'h')}, n.pid)) AS nx, arg_min(n.y, ({O.d2('n', 'h')}, n.pid)) AS ny FROM h, n GROUP BY h.pid, h.x, h.y),
e AS (SELECT p.pid, max({O.d2('p', 'h')}) AS far FROM p, h GROUP BY p.pid), a AS (SELECT p.pid, max({O.d2('p', 'n')}) AS far FROM p, n GROUP BY p.pid),
b AS (SELECT (p.x - s.x) * (p.x - s.x) + (p.y - s.y) * (p.y - s.y) >= e.far AS exact, (p.x - s.nx) * (p.x - s.nx) + (p.y - s.ny) * (p.y - s.ny) >= a.far AS approx FROM p JOIN e USING (pid) JOIN a USING (pid), s)
SELECT count(*) FILTER (exact) AS n_exact, count(*) FILTER (approx) AS n_approx, count(*) FILTER (exact AND approx) AS n_both,
  round(CASE WHEN count(*) FILTER (approx) > 0 THEN count(*) FILTER (exact AND approx) / count(*) FILTER (approx) ELSE 1.0::DOUBLE END, 6) AS precision,
  round(CASE WHEN count(*) FILTER (exact) > 0 THEN count(*) FILTER (exact AND approx) / count(*) FILTER (exact) ELSE 1.0::DOUBLE END, 6) AS recall FROM b) t"""


@register(" UNION ALL ".join(map(_approx_quality_sql, _KERNELS)))
def w_approx(spark, sf):
    """The approximate two-colour search on a large group in 3 % of the space, over PT_MAP: edge error, precision and recall by kernel size, all corners asked, one pass."""
    g = load_group(spark, sf, "PT_PART", 3)
    ring = H.collect_hull(g)
    kernels = {k: H.kernel_hull(g, k) for k in _KERNELS}
    rows, asked = [], []

    def ask(k, q, place, rivals):
        rows.extend(W._cell_rows(len(asked), far_cell(place, rivals)))
        asked.append((len(asked), k, q.pid))

    for q in ring:
        ask(0, q, q, ring)
        for k, kernel in kernels.items():
            ask(k, q, min(kernel, key=lambda p: ((p.x - q.x) ** 2 + (p.y - q.y) ** 2, p.pid)), kernel)
    names = spark.createDataFrame(asked, "qid long, k int, corner long")
    # a number for each row stands for its id, which of lineitem passes 64 bits on large tables
    points = load_points(spark, sf, "PT_MAP").select(F.monotonically_increasing_id().alias("pid"), "x", "y")
    met = W.box_join(points, spark.createDataFrame(rows, W.CELLS)).join(F.broadcast(names), "qid")
    # of each point and corner: whether the exact cell holds it, and which kernels' cells do
    held = met.groupBy("pid", "corner").agg(F.collect_set("k").alias("ks"))
    every = held.select("ks", F.explode(F.array(*map(F.lit, _KERNELS))).alias("k")).select("k", F.array_contains("ks", 0).alias("e"), F.expr("array_contains(ks, k)").alias("a"))
    n = every.groupBy("k").agg(F.count_if("e").alias("n_exact"), F.count_if("a").alias("n_approx"), F.count_if(F.col("e") & F.col("a")).alias("n_both"))
    errors = spark.createDataFrame([(k, round(edge_error(ring, kernel), 3)) for k, kernel in kernels.items()], "k int, edge_error double")
    rate = lambda x, y: F.round(F.when(F.col(y) > 0, F.col(x) / F.col(y)).otherwise(1.0), 6)
    return errors.join(n, "k").select("k", "edge_error", "n_exact", "n_approx", "n_both", rate("n_both", "n_approx").alias("precision"), rate("n_both", "n_exact").alias("recall"))


# ---- measures ----


@register(f"""WITH b AS {O.boxes(CUST)}, h AS (SELECT pid, x, y FROM {O.hull(SUPP)} t), c AS (SELECT q.pid AS qid, 2 * (q.x - r.x) AS a, 2 * (q.y - r.y) AS b, q.x * q.x + q.y * q.y - r.x * r.x - r.y * r.y AS c FROM h q JOIN h r ON q.pid <> r.pid),
k AS (SELECT c.qid, b.page_id FROM b AS b, c AS c GROUP BY c.qid, b.page_id HAVING bool_and(c.a * (CASE WHEN c.a > 0 THEN xmin ELSE xmax END) + c.b * (CASE WHEN c.b > 0 THEN ymin ELSE ymax END) <= c.c))
SELECT h.pid AS qid, count(k.page_id) AS pages FROM h LEFT JOIN k ON k.qid = h.pid GROUP BY h.pid""")
def io_pages_bi(spark, sf):
    """Pages that the range query of each corner of Q may touch."""
    pages = G.pack(load_points(spark, sf, "PT_CUST")).persist()
    ring = H.collect_hull(load_points(spark, sf, "QG_SUPP"))
    return union([G.page_hits(pages, [half_plane(q, c) for c in ring if c != q]).agg(F.lit(q.pid).cast("long").alias("qid"), F.count(F.lit(1)).alias("pages")) for q in ring])


_OUTSIDE = [s for s in SITES if s[0] in (4, 6)]


@register(f"""WITH b AS {O.boxes(CUST)}, h AS (SELECT pid, x, y FROM {O.hull(CUST)} t), q(qid, x, y) AS {O.values(_OUTSIDE)},
c AS (SELECT q.qid, 2 * (q.x - r.x) AS a, 2 * (q.y - r.y) AS b, q.x * q.x + q.y * q.y - r.x * r.x - r.y * r.y AS c FROM q, h r),
k AS (SELECT c.qid, b.page_id FROM b AS b, c AS c GROUP BY c.qid, b.page_id HAVING bool_and(c.a * (CASE WHEN c.a > 0 THEN xmin ELSE xmax END) + c.b * (CASE WHEN c.b > 0 THEN ymin ELSE ymax END) <= c.c))
SELECT q.qid, count(k.page_id) AS pages FROM q LEFT JOIN k ON k.qid = q.qid GROUP BY q.qid""")
def io_pages_mono(spark, sf):
    """Pages that the range query of the hull cell may touch, for sites outside the hull (all old corners compete)."""
    p = load_points(spark, sf, "PT_CUST")
    pages, ring = G.pack(p).persist(), H.collect_hull(p)
    return union([G.page_hits(pages, [half_plane((x, y), c) for c in ring]).agg(F.lit(i).cast("long").alias("qid"), F.count(F.lit(1)).alias("pages")) for i, x, y in _OUTSIDE])


_RUNS = "SELECT 'w' AS run, 'a' || (pid % 3) AS algo, pid AS qid, CAST(x AS DOUBLE) AS cpu_ms, y AS pages FROM ({p}) t"


@register(f"SELECT run, algo, count(*) AS queries, round(avg(cpu_ms), 3) AS cpu_ms, round(avg(pages), 3) AS pages, quantile_cont(pages::DOUBLE, 0.05) AS p05, quantile_cont(pages::DOUBLE, 0.95) AS p95 FROM ({_RUNS.format(p=CUST)}) t GROUP BY run, algo")
def run_summary(spark, sf):
    runs = load_points(spark, sf, "PT_CUST").selectExpr("'w' AS run", "concat('a', pid % 3) AS algo", "pid AS qid", "CAST(x AS DOUBLE) AS cpu_ms", "y AS pages")
    return M.summary(runs)


@register(f"WITH n AS (SELECT count(*) AS n FROM ({ORDERS}) t), m AS (SELECT count(*) AS m FROM ({SUPP}) t) SELECT kind, round(io, 3) AS io FROM n, m, LATERAL (VALUES ('mono_brute', n * n / 170.0), ('bi_brute', n / 170.0), ('bi_brute_disk', m * n / 170.0), ('hull', n / 170.0)) v(kind, io)".replace("170.0", "170::DOUBLE"))
def predicted_io(spark, sf):
    n, m = load_points(spark, sf, "PT_ORDERS").count(), load_points(spark, sf, "QG_SUPP").count()
    return spark.createDataFrame([(k, round(M.predict_io(k, n, m), 3)) for k in ("mono_brute", "bi_brute", "bi_brute_disk", "hull")], "kind string, io double")


@register(f"WITH p AS ({CUST}), o AS (SELECT p.pid, row_number() OVER (PARTITION BY p.pid ORDER BY r.pid) AS k, {O.d2('p', 'r')} > p.x * p.x + p.y * p.y AS further FROM p, p r) SELECT pid, coalesce(min(k) FILTER (further), max(k)) AS examined FROM o GROUP BY pid")
def early_stop_work(spark, sf):
    """Rivals examined for each point before the first further one, in id order."""
    p = load_points(spark, sf, "PT_CUST")
    return early_stop(p, (0, 0))


def early_stop(p, q):
    from pyspark.sql import Window

    from farcell.functions.columns import d2
    from farcell.operators.owned import bounded

    # a rival between earlier ones of its line of equal y is further only where one of these is: each line's new ends are enough
    earlier = Window.partitionBy("y").orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)
    ranked = p.select("pid", "x", "y", F.row_number().over(Window.orderBy("pid")).alias("k"))
    new = ranked.select("x", "y", "k", F.min("x").over(earlier).alias("low"), F.max("x").over(earlier).alias("high")).where("low IS NULL OR x < low OR x > high")
    r = new.select(F.col("x").alias("rx"), F.col("y").alias("ry"), "k")
    further = d2(F.col("x"), F.col("y"), F.col("rx"), F.col("ry")) > d2(F.col("x"), F.col("y"), F.lit(q[0]), F.lit(q[1]))
    first = p.crossJoin(bounded(r)).groupBy("pid").agg(F.min(F.when(further, F.col("k"))).alias("k"))
    return first.select("pid", F.coalesce("k", F.lit(p.count())).cast("long").alias("examined"))


def measured(spark, points, name: str, sites, page_rows: int = G.PAGE_ROWS, brute: int = 0):
    """Runs of the one-colour methods with page accesses: hull cell and progressive for all sites at once (qid: their number), early-stop brute force for the first ones.

    The hull is known before (static P). Early-stop brute force is charged a pass over the pages for each page of points,
    half of it on average; that is its stated bound with an even chance of an early end.
    """
    p = points.persist()
    pages = G.pack(p, page_rows).persist()
    ring, index, m = H.collect_hull(p), G.index_of(pages), M.Meter(spark)
    leaves = len(index.boxes)
    pages_of = {i: sum(box_may_meet(cell, b) for b in index.boxes.values()) if not (cell := W.mono_cell(ring, (x, y))).empty else 0 for i, x, y in sites}
    m.run(name, "hull cell", len(sites), lambda: (W.mono_batch(p, sites_frame(spark, sites), ring), sum(pages_of.values())))

    def progressively():
        answer, touched = G.progressive_many(index, sites)
        return answer, sum(touched.values())

    m.run(name, "progressive", len(sites), progressively)
    # both ran for all sites together: means a query
    m.rows = [(run, algo, n, cpu / n, round(pages / n), wall / n, rows) for run, algo, n, cpu, pages, wall, rows in m.rows]
    for i, x, y in sites[:brute]:
        m.run(name, "brute early", i, lambda: (W.mono_brute_early(p, (x, y)), leaves + leaves * leaves // 2))
    return m.frame()


def measured_upkeep(spark, sf, name: str, page_rows: int = G.PAGE_ROWS):
    """Every corner deleted in turn by probes: driver CPU and pages touched a deletion."""
    p = load_points(spark, sf, name).persist()
    ring, index, m = H.collect_hull(p), G.index_of(G.pack(p, page_rows).persist()), M.Meter(spark)
    for c in ring:
        index.touched = set()
        m.run(name, "probe", c.pid, lambda: (H.hull_frame(spark, G.hull_delta(ring, "delete", c, index)), len(index.touched)))
        index.touched = set()
        m.run(name, "triangle", c.pid, lambda: (H.hull_frame(spark, G.hull_delta(ring, "delete", c, index, how="triangle")), len(index.boxes)))
    return m.frame()


def measured_two_colours(spark, sf, group: str = "PT_PART", page_rows: int = G.PAGE_ROWS, name: str = "PT_ORDERS"):
    """Pages of the range query for corners of groups of growing size in 3 % of the space, against brute force."""
    p = load_points(spark, sf, name).persist()
    index, rows = G.index_of(G.pack(p, page_rows).persist()), []
    for n in SIZES:
        ring = H.collect_hull(load_group(spark, sf, group, 3, n))
        hits = [sum(box_may_meet(far_cell(q, ring), b) for b in index.boxes.values()) for q in ring]
        rows.append((n, len(ring), sum(hits) / len(hits), float(len(index.boxes))))
    return spark.createDataFrame(rows, "members int, corners int, pages double, pages_brute double")
