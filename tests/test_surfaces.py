"""SQL functions, table functions and the page source."""

from pyspark.sql import functions as F

from farcell.functions import udfs
from farcell.operators import hull as H
from farcell.operators import owned as W
from farcell.operators import pages as G
from farcell.sources import page_source
from farcell.sources.points import load_points


def test_functions_in_sql(spark, sf):
    udfs.register(spark)
    p, g = load_points(spark, sf, "PT_CUST"), load_points(spark, sf, "QG_SUPP")
    p.createOrReplaceTempView("p")
    g.createOrReplaceTempView("g")
    ring = H.collect_hull(p)
    want = {(c.pid, c.x, c.y) for c in ring}
    assert {tuple(r) for r in spark.sql("SELECT inline(h) FROM (SELECT hull_agg(x, y, pid) AS h FROM p)").collect()} == want
    assert {tuple(r) for r in spark.sql("SELECT * FROM hull_points(TABLE(p) WITH SINGLE PARTITION)").collect()} == want
    assert spark.sql("SELECT count(*) FROM p, (SELECT hull_agg(x, y, pid) AS h FROM p) WHERE ring_contains(x, y, h)").first()[0] == p.count()
    owned = spark.sql("SELECT owner, pid FROM p, (SELECT owner, collect_list(struct(a, b, c)) AS cons FROM owned_cells(TABLE(g) WITH SINGLE PARTITION) GROUP BY owner) WHERE forall(cons, k -> k.a * x + k.b * y <= k.c)")
    counts = {r.qid: r.n_owned for r in W.census(p, g).collect() if r.n_owned}
    assert {r.owner: r["count"] for r in owned.groupBy("owner").count().collect()} == counts
    H.points_frame(spark, H.collect_hull(g)).createOrReplaceTempView("corners")
    direct = spark.sql("SELECT owner, count(*) AS n FROM bi_owned(TABLE(p), (SELECT collect_list(struct(pid, x, y)) FROM corners)) GROUP BY owner")
    assert {r.owner: r.n for r in direct.collect()} == counts


def test_page_source_filters(spark, sf, tmp_path):
    page_source.register(spark)
    pages = G.pack(load_points(spark, sf, "PT_ORDERS"), 50)
    page_source.save_pages(pages, f"file://{tmp_path}/pages")
    back = spark.read.format("farcell_pages").option("path", f"file://{tmp_path}/pages").load()
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, pages.collect()))
    part = back.where((F.col("x") >= 20000) & (F.col("x") <= 30000))
    assert part.count() == pages.where("x BETWEEN 20000 AND 30000").count() > 0
