"""Streams replayed over files equal their batch forms."""

from pyspark.sql import functions as F

from farcell.functions.exact import Pt, far_cell, hull_of
from farcell.operators.hull import collect_hull
from farcell.plans.around import _LIVE
from farcell.streaming import live


def stream(spark, sf, tmp_path):
    folder = f"{tmp_path}/events"
    spark.read.parquet(f"{sf}/events.parquet").repartition(3).write.parquet(f"file://{folder}")
    return live.points_of_events(live.event_stream(spark, f"file://{folder}")), live.points_of_events(spark.read.parquet(f"{sf}/events.parquet"))


def test_live_hull_equals_batch_and_survives_a_restart(spark, sf, tmp_path):
    points, batch = stream(spark, sf, tmp_path)
    for _ in range(2):  # the second run finds nothing new
        live.stream_hull(points.select("pid", "x", "y"), f"file://{tmp_path}/hull", f"file://{tmp_path}/ck").awaitTermination()
        version, ring = live.HullState(spark, f"file://{tmp_path}/hull").read()
        assert version == 2 and ring == collect_hull(batch)


def test_live_hull_under_inserts_moves_and_deletes(spark, sf, tmp_path):
    batch = live.points_of_events(spark.read.parquet(f"{sf}/events.parquet"))
    base = batch.where("pid <= 200").select((F.col("pid") % 40).alias("pid"), "x", "y").dropDuplicates(["pid"]).persist()
    rows = {r.pid: Pt(r.x, r.y, r.pid) for r in base.collect()}
    # each step deletes the corners that stand then, moves some points and inserts others
    told, seq, wants = [], 0, []
    fresh = [Pt(r.x, r.y, r.pid) for r in batch.where("pid between 201 and 260").orderBy("pid").collect()]
    for step in range(3):
        one = [("delete", c) for c in hull_of(rows.values())[: 3 + step]]
        one += [("insert", Pt(p.y, p.x, p.pid)) for p in list(rows.values())[step::7]]
        one += [("insert", p) for p in fresh[step::3]] + [("delete", Pt(0, 0, 999_999))]
        told.append([(seq := seq + 1, op, p.pid, p.x, p.y) for op, p in one])
        for op, p in one:
            rows.pop(p.pid, None)
            if op == "insert":
                rows[p.pid] = p
        wants.append(hull_of(rows.values()))
    schema = "seq long, op string, pid long, x long, y long"
    for one in told:
        spark.createDataFrame(one, schema).coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/updates")
    got = {}
    for _ in range(2):  # the second run finds nothing new
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"file://{tmp_path}/updates")
        live.stream_updates(stream, f"file://{tmp_path}/state", f"file://{tmp_path}/ck", base, got.__setitem__).awaitTermination()
    assert [got[k] for k in sorted(got)] == wants
    state = live.HullState(spark, f"file://{tmp_path}/state")
    assert state.versions() == [1, 2] and state.read() == (2, wants[-1])
    assert {tuple(r) for r in live.points_after(spark, f"file://{tmp_path}/state", 2, base).collect()} == {(p.pid, p.x, p.y) for p in rows.values()}


def test_census_and_standing_query(spark, sf, tmp_path):
    points, batch = stream(spark, sf, tmp_path)
    got = {r.qid: r.n_owned for r in live.collect_stream(live.stream_census(points, _LIVE), "census", f"file://{tmp_path}/c1").collect()}
    assert sum(got.values()) == batch.count()
    cell = far_cell(_LIVE[1], _LIVE)
    rows = live.collect_stream(live.stream_owned(points, cell), "standing", f"file://{tmp_path}/c2", "append")
    assert rows.count() == live.stream_owned(batch, cell).count() > 0


def test_windows_and_watermark(spark, sf, tmp_path):
    points, batch = stream(spark, sf, tmp_path)
    want = sorted(map(tuple, live.windowed_census(batch, _LIVE).collect()))
    got = live.collect_stream(live.windowed_census(points, _LIVE), "windows", f"file://{tmp_path}/c3")
    assert sorted(map(tuple, got.collect())) == want
    late = live.collect_stream(live.windowed_census(points, _LIVE, late="1 hour"), "late", f"file://{tmp_path}/c4", "append")
    assert late.agg(F.sum("n_owned")).first()[0] <= batch.count()


def test_duplicates_go(spark, sf, tmp_path):
    points, batch = stream(spark, sf, tmp_path)
    twice = points.unionByName(points)
    got = live.collect_stream(live.deduplicated(twice, "60 days").select("pid"), "dedup", f"file://{tmp_path}/c5", "append")
    assert got.count() == batch.count() and Pt(0, 0, 1) == _LIVE[0]


def test_group_hulls_equal_batch(spark, sf, tmp_path):
    points, batch = stream(spark, sf, tmp_path)
    rows = live.collect_stream(live.stream_group_hull(points, "event_type"), "groups", f"file://{tmp_path}/c6", "append").collect()
    for kind in {r.event_type for r in batch.select("event_type").distinct().collect()}:
        last = max(r.seen for r in rows if r.grp == kind)
        assert {(r.pid, r.x, r.y) for r in rows if r.grp == kind and r.seen == last} == {(p.pid, p.x, p.y) for p in collect_hull(batch.where(F.col("event_type") == kind))}


def test_pairs_of_updates(spark, sf, tmp_path):
    points, batch = stream(spark, sf, tmp_path)
    moved = points.withColumn("ts", F.expr("ts + INTERVAL 10 MINUTES"))
    got = live.collect_stream(live.pair_updates(points, moved, late="60 days"), "pairs", f"file://{tmp_path}/c7", "append")
    assert got.count() == batch.count()
