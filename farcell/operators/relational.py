"""Joins, windows and set operators around the methods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from farcell.functions.columns import d2
from farcell.functions.exact import SIDE
from farcell.operators.hull import local_hulls


def join_as(left: DataFrame, right: DataFrame, on, strategy: str = "merge", how: str = "inner") -> DataFrame:
    """An equi-join with a strategy hint: merge, shuffle_hash or broadcast."""
    return left.join(right.hint(strategy), on, how)


def as_of(left: DataFrame, right: DataFrame, time: str, by: str, value: str) -> DataFrame:
    """left with the latest right value at or before its time in the same group: one window over the union."""
    r = right.select(F.col(by), F.col(time), F.lit(0).alias("side_"), F.col(value).alias("seen_"), *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns if c not in (by, time)])
    both = left.select(by, time, F.lit(1).alias("side_"), F.lit(None).cast(right.schema[value].dataType).alias("seen_"), *[c for c in left.columns if c not in (by, time)]).unionByName(r)
    w = Window.partitionBy(by).orderBy(time, "side_").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(value, F.last("seen_", ignorenulls=True).over(w)).where("side_ = 1").drop("side_", "seen_")


def interval_join(left: DataFrame, right: DataFrame, time: str, seconds: int) -> DataFrame:
    """Pairs whose whole-second times differ by at most `seconds`: an equi-join on time buckets, then the exact test.

    Columns of right are prefixed r_. Each left row is put into its bucket and both neighbours, so no pair is missed.
    """
    bucket = lambda c: F.floor(F.col(c) / seconds)
    l = left.withColumn("bucket_", F.explode(F.array(*[bucket(time) + k for k in (-1, 0, 1)])))
    r = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("bucket_", bucket(f"r_{time}"))
    return l.join(r, "bucket_").where(F.abs(F.col(time) - F.col(f"r_{time}")) <= seconds).drop("bucket_")


def box_range_join(points: DataFrame, boxes: DataFrame, grid: int = 16) -> DataFrame:
    """(box_id, pid) of points in boxes (box_id, x0, y0, x1, y1): grid equi-join, then the exact test."""
    side = SIDE // grid
    cell = lambda c: F.floor(F.col(c) / side)
    spread = boxes.withColumn("gx", F.explode(F.sequence(cell("x0"), cell("x1")))).withColumn("gy", F.explode(F.sequence(cell("y0"), cell("y1"))))
    return points.withColumn("gx", cell("x")).withColumn("gy", cell("y")).join(spread, ["gx", "gy"]).where("x BETWEEN x0 AND x1 AND y BETWEEN y0 AND y1").select("box_id", "pid")


def lateral_furthest(points: DataFrame, group: DataFrame) -> DataFrame:
    """(pid, owner): the furthest member of each point by a lateral top-1 over the corners, which alone can be furthest."""
    corners = local_hulls(local_hulls(group).repartition(1))
    far = corners.select(F.col("pid").alias("owner"), d2(F.col("x"), F.col("y"), F.col("px").outer(), F.col("py").outer()).alias("d")).orderBy(F.desc("d"), "owner").limit(1)
    return points.select("pid", F.col("x").alias("px"), F.col("y").alias("py")).lateralJoin(far).select("pid", "owner")


def rank_rivals(points: DataFrame, group: DataFrame, policy: str = "row_number", top: int | None = None) -> DataFrame:
    """(pid, qid, k) ranks of members by distance, furthest first; policy is the name of a ranking function.

    top: ranks up to it alone. Distance is convex along a line of equal y, so a member of such a rank has one from either
    end of its line, and the others are left out before the pairs are made.
    """
    if top is not None:
        ends = [getattr(F, policy)().over(Window.partitionBy("y").orderBy(x, *(["pid"] if policy == "row_number" else []))) for x in (F.asc("x"), F.desc("x"))]
        group = group.select("*", ends[0].alias("low_"), ends[1].alias("high_")).where((F.col("low_") <= top) | (F.col("high_") <= top))
    pairs = points.crossJoin(F.broadcast(group.select(F.col("pid").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy")))).withColumn("d", d2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy")))
    order = (F.desc("d"), "qid") if policy == "row_number" else (F.desc("d"),)
    ranked = pairs.select("pid", "qid", getattr(F, policy)().over(Window.partitionBy("pid").orderBy(*order)).cast("long").alias("k"))
    return ranked if top is None else ranked.where(F.col("k") <= top)


def ranks_with_ties(points: DataFrame, group: DataFrame, top: int) -> DataFrame:
    """(pid, qid, rank, dense) of the members with a rank up to `top`, furthest first. Members of one place share a pair."""
    places = group.groupBy("x", "y").agg(F.collect_list("pid").alias("qids"), F.count(F.lit(1)).alias("n"))
    before = [F.coalesce(F.sum("n").over(Window.partitionBy("y").orderBy(x).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) for x in (F.asc("x"), F.desc("x"))]
    ends = places.select("*", before[0].alias("low_"), before[1].alias("high_")).where((F.col("low_") < top) | (F.col("high_") < top))
    ends = ends.select(F.col("x").alias("qx"), F.col("y").alias("qy"), "qids", "n")
    pairs = points.crossJoin(F.broadcast(ends.drop("qids"))).withColumn("d", d2(F.col("x"), F.col("y"), F.col("qx"), F.col("qy")))
    w = Window.partitionBy("pid").orderBy(F.desc("d"))
    # rows of one distance share a rank: the members at greater distances are those up to it less the tied ones
    ranked = pairs.select("pid", "qx", "qy", (F.sum("n").over(w) - F.sum("n").over(Window.partitionBy("pid", "d")) + 1).alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"))
    return ranked.where(F.col("rank") <= top).join(F.broadcast(ends.drop("n")), ["qx", "qy"]).select("pid", F.explode("qids").alias("qid"), "rank", "dense")


def sessions(df: DataFrame, time: str, by: str, gap: int) -> DataFrame:
    """(by, start, n) of runs of rows less than `gap` apart; a row of no time is a run of its own.

    session_window is not used: it joins rows exactly `gap` apart and leaves out rows of no time.
    """
    w = Window.partitionBy(by).orderBy(F.col(time).asc_nulls_last())
    begins = df.withColumn("new_", F.coalesce(F.col(time) - F.lag(time).over(w) >= gap, F.lit(True)).cast("long"))
    runs = begins.withColumn("run_", F.sum("new_").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return runs.groupBy(by, "run_").agg(F.min(time).alias("start"), F.count(F.lit(1)).alias("n")).select(by, "start", "n")


def ring_edges(ring: DataFrame) -> DataFrame:
    """(seq, x, y, nx, ny): each corner with the next one, the last with the first."""
    w = Window.orderBy("seq")
    first = lambda c: F.first(c).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return ring.select("seq", "x", "y", F.coalesce(F.lead("x").over(w), first("x")).alias("nx"), F.coalesce(F.lead("y").over(w), first("y")).alias("ny"))


def combine(a: DataFrame, b: DataFrame, op: str) -> DataFrame:
    """union, union_all, intersect, intersect_all, except, except_all by column name."""
    b = b.select(*a.columns)
    return {"union": lambda: a.unionByName(b).distinct(), "union_all": lambda: a.unionByName(b), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[op]()


def hash_sample(df: DataFrame, one_in: int, by: str = "pid") -> DataFrame:
    return df.where(F.pmod(F.col(by), F.lit(one_in)) == 0)


def topk_furthest(points: DataFrame, q, k: int, by: str | None = None) -> DataFrame:
    """(pid, d2) of the k points furthest from q, by group if asked."""
    d = points.withColumn("d2", d2(F.col("x"), F.col("y"), F.lit(q[0]), F.lit(q[1])))
    if by is None:
        return d.orderBy(F.desc("d2"), "pid").limit(k).select("pid", "d2")
    rank = F.row_number().over(Window.partitionBy(by).orderBy(F.desc("d2"), "pid"))
    return d.withColumn("k_", rank).where(F.col("k_") <= k).select(by, "pid", "d2")


def salted_count(df: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Counts by a key that may hold a third of all rows, in two steps."""
    return df.groupBy(key, F.pmod(F.xxhash64(*df.columns), F.lit(salts)).alias("salt_")).count().groupBy(key).agg(F.sum("count").alias("n"))


def within(q, r: int) -> Column:
    """Points within r of q: the box first, then the circle."""
    box = F.col("x").between(q[0] - r, q[0] + r) & F.col("y").between(q[1] - r, q[1] + r)
    return box & (d2(F.col("x"), F.col("y"), F.lit(q[0]), F.lit(q[1])) <= r * r)
