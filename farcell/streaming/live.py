"""Streams: a live hull, standing queries, and censuses over a stream of points."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farcell.functions.columns import in_cell
from farcell.functions.exact import FarCell, Pt, hull_of
from farcell.operators.hull import collect_hull, points_frame
from farcell.operators.owned import assign_owner
from farcell.operators.pages import hull_apply

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def points_of_events(events: DataFrame) -> DataFrame:
    """(pid, x, y, ts, event_type): events on the lattice, with a time that watermarks accept."""
    x = F.expr("CAST(round(value * 100) AS BIGINT) * 100000 DIV 60000")
    y = F.expr("CAST(timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01', ts) AS BIGINT) * 100000 DIV 2592000")
    return events.select(F.col("event_id").alias("pid"), x.alias("x"), y.alias("y"), F.col("ts").cast("timestamp").alias("ts"), "event_type").where("x IS NOT NULL AND y IS NOT NULL")


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)


CORNERS = "pid long, x long, y long"
LOG = "pid long, seq long, op string, x long, y long, v long"


class HullState:
    """The live hull as numbered versions in a folder, the last two of which are kept; a batch that is run again writes the same version."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _folder(self, name: str):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        return path, path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def versions(self) -> list[int]:
        """The versions that have been written to their end."""
        pattern, fs = self._folder("v=*/_SUCCESS")
        return sorted(int(f.getPath().getParent().getName()[2:]) for f in fs.globStatus(pattern) or ())

    def read(self, version: int | None = None) -> tuple[int, list[Pt]]:
        """The last version, or the last one up to a given one; (-1, no corners) if there is none. One version alone is read."""
        found = [v for v in self.versions() if version is None or v <= version]
        if not found:
            return -1, []
        rows = self.spark.read.schema(CORNERS).parquet(f"{self.path}/v={found[-1]}").collect()
        return found[-1], hull_of([Pt(r.x, r.y, r.pid) for r in rows])

    def write(self, version: int, ring: list[Pt]) -> None:
        points_frame(self.spark, ring).coalesce(1).write.mode("overwrite").parquet(f"{self.path}/v={version}")
        for old in self.versions()[:-2]:
            path, fs = self._folder(f"v={old}")
            fs.delete(path, True)


def stream_hull(points: DataFrame, state_path: str, checkpoint: str, on_batch: Callable[[int, list[Pt]], None] | None = None):
    """Insert-only live hull: each micro-batch's hull is found where its rows are and joined to the last version."""
    state = HullState(points.sparkSession, state_path)

    def step(batch: DataFrame, batch_id: int) -> None:
        _, ring = state.read(batch_id - 1)
        ring = hull_of([*ring, *collect_hull(batch)])
        if ring:
            state.write(batch_id, ring)
        if on_batch:
            on_batch(batch_id, ring)

    return points.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def net_of(updates: DataFrame) -> DataFrame:
    """(pid, seq, op, x, y): the last of each pid's updates by seq."""
    last = updates.groupBy("pid").agg(F.max(F.struct("seq", "op", "x", "y")).alias("u"))
    return last.select("pid", "u.seq", "u.op", "u.x", "u.y")


def points_after(spark: SparkSession, state_path: str, version: int, base: DataFrame | None = None) -> DataFrame:
    """(pid, x, y): the points after a batch, from the net updates of all batches up to it over the base."""
    log = spark.read.schema(LOG).parquet(f"{state_path}/log").where(F.col("v") <= version)
    last = log.groupBy("pid").agg(F.max(F.struct("v", "op", "x", "y")).alias("u"))
    live = last.where("u.op = 'insert'").select("pid", "u.x", "u.y")
    if base is None:
        return live
    return base.select("pid", "x", "y").join(last.select("pid"), "pid", "left_anti").unionByName(live)


def stream_updates(updates: DataFrame, state_path: str, checkpoint: str, base: DataFrame | None = None, on_batch: Callable[[int, list[Pt]], None] | None = None):
    """Live hull of points under (seq, op, pid, x, y) updates, op 'insert' or 'delete'; an insert of a known pid moves it.

    Within a batch the last update of a pid by seq counts, and later batches go before earlier ones. Each batch's net
    updates are kept as a table of their own, so a batch that is run again writes the same tables and ends with the same
    hull. Inserts are reduced to their own corners where they are. Only when a corner went or moved are the points that
    are left scanned, once, for those beyond the runs of corners that went. Rows without a pid, or inserts without a place, are left out.
    """
    spark = updates.sparkSession
    state = HullState(spark, state_path)

    def step(batch: DataFrame, batch_id: int) -> None:
        told = batch.where("pid is not null and (op = 'delete' or op = 'insert' and x is not null and y is not null)")
        folder = f"{state_path}/log/v={batch_id}"
        net_of(told).write.mode("overwrite").parquet(folder)
        net = spark.read.schema(LOG).parquet(folder)
        version, ring = state.read(batch_id - 1)
        if version < 0 and base is not None:
            ring = collect_hull(base)
        gone = {r.pid for r in net.join(F.broadcast(points_frame(spark, ring).select("pid")), "pid", "left_semi").select("pid").collect()}
        after = points_after(spark, state_path, batch_id, base) if gone else None
        ring = hull_apply(ring, after, collect_hull(net.where("op = 'insert'")), gone)
        state.write(batch_id, ring)
        if on_batch:
            on_batch(batch_id, ring)

    return updates.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_owned(points: DataFrame, cell: FarCell) -> DataFrame:
    """A standing query: a stateless filter while the hull, and so the cell, stays."""
    return points.where(in_cell(cell)).select("pid", "x", "y")


def stream_census(points: DataFrame, ring: list[Pt]) -> DataFrame:
    """(qid, n_owned) over a stream of points against fixed corners, in complete or update mode."""
    owned = assign_owner(points.select("pid", "x", "y"), ring)
    return owned.groupBy(F.col("owner").alias("qid")).agg(F.count(F.lit(1)).alias("n_owned"))


def windowed_census(points: DataFrame, ring: list[Pt], width: str = "1 day", slide: str | None = None, late: str | None = None) -> DataFrame:
    """(start, qid, n_owned) by tumbling or sliding windows of event time; `late` sets a watermark."""
    if late:
        points = points.withWatermark("ts", late)
    owners = F.greatest(*[F.struct(((F.col("x") - p.x) * (F.col("x") - p.x) + (F.col("y") - p.y) * (F.col("y") - p.y)).alias("d"), F.lit(-p.pid).cast("long").alias("n")) for p in ring])
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return points.withColumn("qid", -owners["n"]).groupBy(w.alias("w"), "qid").agg(F.count(F.lit(1)).alias("n_owned")).select(F.col("w.start").alias("start"), "qid", "n_owned")


def deduplicated(updates: DataFrame, late: str = "1 hour") -> DataFrame:
    return updates.withWatermark("ts", late).dropDuplicatesWithinWatermark(["pid"])


def collect_stream(df: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """All of a bounded stream through a memory table; for tests and small reports."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def stream_group_hull(points: DataFrame, key: str) -> DataFrame:
    """(grp, seen, pid, x, y): the corners of every group after each batch that has rows of it; insert-only, corners are the state."""
    import pandas as pd

    def step(group, batches, state):
        pids, xs, ys, seen = state.get if state.exists else ([], [], [], 0)
        ring = [Pt(x, y, p) for p, x, y in zip(pids, xs, ys)]
        for b in batches:
            ring = hull_of([*ring, *map(Pt, b["x"].tolist(), b["y"].tolist(), b["pid"].tolist())])
            seen += len(b)
        state.update(([p.pid for p in ring], [p.x for p in ring], [p.y for p in ring], seen))
        yield pd.DataFrame({"grp": group[0], "seen": seen, "pid": [p.pid for p in ring], "x": [p.x for p in ring], "y": [p.y for p in ring]})

    rows = points.select(F.col(key).cast("string").alias("grp"), "pid", "x", "y")
    return rows.groupBy("grp").applyInPandasWithState(step, "grp string, seen long, pid long, x long, y long", "pids array<long>, xs array<long>, ys array<long>, seen long", "append", "NoTimeout")


def pair_updates(inserts: DataFrame, deletes: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Deletes met with the insert of their pid not longer before than `within`: a stream-stream interval join; rows later than `late` are dropped."""
    a = inserts.select(F.col("pid"), F.col("ts").alias("inserted")).withWatermark("inserted", late)
    b = deletes.select(F.col("pid").alias("gone"), F.col("ts").alias("deleted")).withWatermark("deleted", late)
    return a.join(b, F.expr(f"pid = gone AND deleted >= inserted AND deleted <= inserted + INTERVAL {within}")).select("pid", "inserted", "deleted")
