"""Page index: leaf pages of points and a directory of their boxes; range queries, progressive search, probes, hull upkeep."""

from __future__ import annotations

import heapq
import math
from collections import defaultdict
from collections.abc import Generator, Iterable, Iterator
from dataclasses import dataclass, field
from functools import reduce
from operator import or_

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from farcell.functions.columns import box_inside, box_meets, in_cell
from farcell.functions.exact import FarCell, Pt, box_distances, box_may_cut, box_may_meet, box_offsets, clip_by, half_plane, hull_of, open_cell, side_of, space_of, turn
from farcell.operators.hull import collect_hull, local_hulls
from farcell.operators.owned import at, none_of

PAGE_ROWS = 170
FANOUT = 102
#: Directory rows that the driver takes at most: 8 bytes a number, 40 MB at a million.
DIRECTORY_ROWS = 1_000_000
#: Rows that one task ranks.
RANK_ROWS = 250_000
#: Page ids of a slab begin at its number times this.
RUNS = 10_000_000


def pack(points: DataFrame, page_rows: int = PAGE_ROWS, mode: str = "rank") -> DataFrame:
    """(page_id, slab, pid, x, y): square-ish pages by sorting into slabs of x, then runs of y.

    rank: exact ranks, counted from those inside ranges of (x, y); a task ranks some RANK_ROWS rows, more where that many share a place.
    range: slabs by a range shuffle on x, runs cut inside each; one shuffle at any size.
    """
    if mode == "rank":
        n = points.count()
        slabs = max(1, math.ceil(math.sqrt(n / page_rows)))
        per_slab = max(1, math.ceil(n / slabs))
        ranked = _ranked(points, n).withColumn("slab", F.expr(f"rank_ div {per_slab}")).select("slab", "pid", "x", "y")
        run = F.floor((F.row_number().over(Window.partitionBy("slab").orderBy("y", "x", "pid")) - 1) / page_rows)
        return ranked.withColumn("run", run).select((F.col("slab") * 100000 + F.col("run")).cast("long").alias("page_id"), "slab", "pid", "x", "y")

    rows = points.count()
    slabs = max(1, math.ceil(math.sqrt(rows / page_rows)))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, row = None, 0
        for b in batches:
            if not b.num_rows:
                continue
            slab = b.column(0).to_numpy(zero_copy_only=False)
            first = np.concatenate([[True], slab[1:] != slab[:-1]])
            if last is not None:
                first[0] = slab[0] != last
            begin = np.maximum.accumulate(np.where(first, np.arange(len(slab)), -1))
            place = np.arange(len(slab)) - begin + np.where(begin < 0, row + 1, 0) - (begin < 0)
            row, last = int(place[-1]), slab[-1]
            ids = slab * RUNS + place // page_rows
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(slab), *b.columns[1:]], names=["page_id", "slab", "pid", "x", "y"])

    # slab borders are quantiles of x, about as many as pages have rows of; runs of y are cut inside each slab
    borders = points.approxQuantile("x", [k / slabs for k in range(1, slabs)], 0.25 / slabs) if slabs > 1 else []
    borders = sorted({int(v) for v in borders})
    slab = F.expr(f"cast(array_size(filter(array({', '.join(f'{v}L' for v in borders)}), b -> b < x)) as bigint)") if 0 < len(borders) <= 512 else None
    if slab is None and borders:
        # many slabs: a border is found by the range shuffle itself, a slab a partition
        dealt = points.select("pid", "x", "y").repartitionByRange(len(borders) + 1, "x").withColumn("slab", F.spark_partition_id().cast("long"))
    else:
        dealt = points.select("pid", "x", "y").withColumn("slab", slab if slab is not None else F.lit(0).cast("long")).repartition("slab")
    return dealt.select("slab", "pid", "x", "y").sortWithinPartitions("slab", "y", "x", "pid").mapInArrow(cut, "page_id long, slab long, pid long, x long, y long")


def _ranked(points: DataFrame, n: int) -> DataFrame:
    """points with rank_, from 0 by (x, y, pid): the rows before each range, known from a count, and the rank inside it."""
    ranges = math.ceil(n / RANK_ROWS)
    points = points.select("pid", "x", "y")
    if ranges < 2:
        return points.withColumn("rank_", F.row_number().over(Window.orderBy("x", "y", "pid")).cast("long") - 1)
    # borders may be about right: each row finds its own range by them
    place = f"x * {1 << 31}L + y"
    borders = points.selectExpr(f"{place} AS place").approxQuantile("place", [k / ranges for k in range(1, ranges)], 0.1 / ranges)
    borders = sorted({int(v) for v in borders})
    placed = points.withColumn("range_", F.expr(" + ".join(["0", *(f"int({v}L < {place})" for v in borders)])))
    counts = dict(placed.groupBy("range_").count().collect())
    before = [sum(c for r, c in counts.items() if r < k) for k in range(len(borders) + 1)]
    inside = F.row_number().over(Window.partitionBy("range_").orderBy("x", "y", "pid"))
    start = F.element_at(F.array(*[F.lit(b).cast("long") for b in before]), F.col("range_") + 1)
    return placed.withColumn("rank_", start + inside - 1).drop("range_")


def directory(pages: DataFrame, fanout: int = FANOUT) -> DataFrame:
    """(page_id, parent_id, level, xmin, ymin, xmax, ymax, n_points): leaves and one level of parents (slabs)."""
    box = [F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.max("x").alias("xmax"), F.max("y").alias("ymax"), F.count(F.lit(1)).alias("n_points")]
    leaves = pages.groupBy("page_id", F.col("slab").alias("parent_id")).agg(*box).select("page_id", "parent_id", F.lit(0).alias("level"), "xmin", "ymin", "xmax", "ymax", "n_points")
    top = leaves.groupBy("parent_id").agg(F.min("xmin").alias("xmin"), F.min("ymin").alias("ymin"), F.max("xmax").alias("xmax"), F.max("ymax").alias("ymax"), F.sum("n_points").alias("n_points"))
    return leaves.union(top.select(F.col("parent_id").alias("page_id"), F.lit(-1).cast("long").alias("parent_id"), F.lit(1).alias("level"), "xmin", "ymin", "xmax", "ymax", "n_points"))


#: Runs of page ids that a read names apart, so that Parquet statistics skip what lies between.
READ_RUNS = 8


@dataclass
class Index:
    """Pages with their leaf boxes on the driver; slabs: the stored folder of each page, where the pages are stored."""

    pages: DataFrame
    boxes: dict[int, tuple[int, int, int, int]]
    sizes: dict[int, int]
    touched: set[int] = field(default_factory=set)
    slabs: dict[int, int] | None = None

    def read(self, ids) -> DataFrame:
        """The rows of some pages. Of stored pages only the slabs' folders and the row groups that hold them are read."""
        ids = sorted(ids)
        self.touched.update(ids)
        rows = self.pages
        if self.slabs is not None:
            rows = rows.where(F.col("slab").isin(sorted({self.slabs[i] for i in ids})))
        if len(ids) > READ_RUNS:
            cuts = sorted(sorted(range(1, len(ids)), key=lambda k: ids[k - 1] - ids[k])[: READ_RUNS - 1])
            runs = [ids[a:b] for a, b in zip([0, *cuts], [*cuts, len(ids)])]
            rows = rows.where(reduce(or_, [F.col("page_id").between(r[0], r[-1]) for r in runs]))
        return rows.where(F.col("page_id").isin(ids))

    @property
    def space(self) -> tuple[int, int, int, int]:
        return space_of([b[:2] for b in self.boxes.values()] + [b[2:] for b in self.boxes.values()])


def index_of(pages: DataFrame, limit: int = DIRECTORY_ROWS, stored: bool = False) -> Index:
    return _indexed(pages, directory(pages).where("level = 0"), limit, stored)


def _indexed(pages: DataFrame, leaves: DataFrame, limit: int, stored: bool) -> Index:
    rows = leaves.limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError("the directory is too large for the driver; use larger pages")
    slabs = {r.page_id: r.parent_id for r in rows} if stored else None
    return Index(pages, {r.page_id: (r.xmin, r.ymin, r.xmax, r.ymax) for r in rows}, {r.page_id: r.n_points for r in rows}, slabs=slabs)


def save_index(pages: DataFrame, path: str) -> None:
    """Pages as Parquet, a folder a slab and pages in order within, and their directory beside them."""
    ordered = pages.select("page_id", "slab", "pid", "x", "y").repartition("slab").sortWithinPartitions("slab", "page_id")
    ordered.write.mode("overwrite").partitionBy("slab").option("parquet.block.size", 1 << 20).parquet(f"{path}/pages")
    directory(pages).write.mode("overwrite").parquet(f"{path}/directory")


def load_index(spark: SparkSession, path: str, limit: int = DIRECTORY_ROWS) -> Index:
    pages = spark.read.schema("page_id long, pid long, x long, y long, slab long").parquet(f"{path}/pages").select("page_id", "slab", "pid", "x", "y")
    return _indexed(pages, spark.read.parquet(f"{path}/directory").where("level = 0"), limit, stored=True)


def cell_scan(index: Index, cell: FarCell) -> DataFrame:
    """Range query: only pages whose box may meet the cell are read."""
    if cell.empty:
        return none_of(index.pages)
    return index.read(i for i, b in index.boxes.items() if box_may_meet(cell, b)).where(in_cell(cell)).select("pid")


def page_hits(pages: DataFrame, cons) -> DataFrame:
    """(page_id, covered): pages that may meet all half-planes, from the directory alone."""
    return directory(pages).where("level = 0").where(box_meets(cons)).select("page_id", box_inside(cons).alias("covered"))


def cell_count(pages: DataFrame, cell: FarCell) -> DataFrame:
    """n: covered pages count by their directory rows, only pages on the border are read."""
    if cell.empty:
        return pages.where(F.lit(False)).agg(F.count(F.lit(1)).alias("n"))
    leaves = directory(pages).where("level = 0")
    whole = leaves.where(box_inside(cell.cons)).agg(F.coalesce(F.sum("n_points"), F.lit(0)).alias("n"))
    border = leaves.where(box_meets(cell.cons) & ~box_inside(cell.cons)).select("page_id")
    part = pages.join(F.broadcast(border), "page_id", "left_semi").where(in_cell(cell)).agg(F.count(F.lit(1)).alias("n"))
    return whole.union(part).agg(F.sum("n").alias("n"))


# ---- progressive search ----


def _wave(index: Index, wanted: dict[int, list[int]], cells: dict[int, FarCell]) -> dict[int, list[tuple[int, int]]]:
    """One job for all sites: the points of each site's pages that bound its cell, clipped where they lie."""
    asking: dict[int, list[int]] = defaultdict(list)
    for site, ids in wanted.items():
        for i in ids:
            asking[i].append(site)
    state = {site: (cells[site].q, list(cells[site].ring)) for site in wanted}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = {site: FarCell(q, [], list(ring)) for site, (q, ring) in state.items()}
        out: dict[int, list] = defaultdict(list)
        for batch in batches:
            page, x, y = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for i in np.unique(page).tolist():
                at = np.nonzero(page == i)[0]
                for site in asking.get(i, ()):
                    if not own[site].empty:
                        out[site] += clip_by(own[site], x[at], y[at])
        rows = []
        for site, cutters in out.items():
            edges = set(own[site].edges())
            rows += [(site, *c) for c in cutters if own[site].empty or half_plane(own[site].q, c) in edges]
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in range(3)], names=["site", "x", "y"])

    found: dict[int, list] = defaultdict(list)
    for r in index.read(asking).select("page_id", "x", "y").mapInArrow(run, "site long, x long, y long").collect():
        found[r.site].append((r.x, r.y))
    return found


def _search(index: Index, q: Pt, order: str, wave: int, largest: int, defer: str) -> Generator[tuple[list[int], FarCell], list[tuple[int, int]], tuple[FarCell, list[int], int]]:
    """One site's search: yields the pages to read with its cell, is sent the points that cut, returns (cell, pages to answer from, pages touched)."""
    rank = {"min": 0, "max": 1, "minmax": 2}[order]
    heap = [(-box_distances(q, b)[rank], i) for i, b in index.boxes.items()]
    heapq.heapify(heap)
    cell, seen, waiting, touched = open_cell(q, space=index.space), [], [], 0

    def shrink(cuts: list[tuple[int, int]]) -> None:
        for c in cuts:
            if not cell.empty:
                cell.clip(half_plane(q, c))

    while heap:
        chosen: list[int] = []
        while heap and len(chosen) < wave:
            _, i = heapq.heappop(heap)
            (chosen if box_may_meet(cell, index.boxes[i]) else waiting).append(i)
        if chosen:
            shrink((yield chosen, cell))
            seen += chosen
            touched += len(chosen)
            wave = min(2 * wave, largest)
        if cell.empty:
            return cell, [], touched
    while waiting:
        able = [i for i in waiting if defer == "all" or box_may_cut(cell, index.boxes[i])]
        waiting = able[largest:]
        if not able:
            break
        shrink((yield able[:largest], cell))
        touched += len(able[:largest])
        if cell.empty:
            return cell, [], touched
    return cell, [i for i in seen if box_may_meet(cell, index.boxes[i])], touched


def progressive_many(index: Index, sites: list[tuple[int, int, int]], order: str = "minmax", wave: int = 4, largest: int = 256, defer: str = "bounded") -> tuple[DataFrame, dict[int, int]]:
    """One colour for many sites (qid, x, y), each best page first: ((qid, pid), pages touched by qid).

    Every site takes its own pages in waves of growing size by decreasing distance bound; a wave's points shrink its
    cell; pages that miss it wait, and are read at the end if they can still cut (all of them with defer='all').
    The waves of all sites are read together, one job a wave, so jobs don't grow with the number of sites.
    """
    empty = index.pages.sparkSession.createDataFrame([], "qid long, pid long")
    if not index.boxes or not sites:
        return empty, {i: 0 for i, _, _ in sites}
    searches = {k: _search(index, at((x, y)), order, wave, largest, defer) for k, (_, x, y) in enumerate(sites)}
    ended: dict[int, tuple[FarCell, list[int], int]] = {}
    sent: dict[int, list | None] = dict.fromkeys(searches)
    while searches:
        asked = {}
        for k in list(searches):
            try:
                asked[k] = searches[k].send(sent[k])
            except StopIteration as end:
                ended[k] = end.value
                del searches[k]
        if asked:
            cut = _wave(index, {k: ids for k, (ids, _) in asked.items()}, {k: cell for k, (_, cell) in asked.items()})
            sent = {k: cut.get(k, []) for k in asked}
    touched = {sites[k][0]: n for k, (_, _, n) in ended.items()}
    answering: dict[int, list[int]] = defaultdict(list)
    for k, (cell, pages, _) in ended.items():
        for i in pages if not cell.empty else ():
            answering[i].append(k)
    if not answering:
        return empty, touched
    planes = {k: (sites[k][0], cell.edges()) for k, (cell, _, _) in ended.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            page, pid, x, y = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for i in np.unique(page).tolist():
                own = np.nonzero(page == i)[0]
                for k in answering.get(i, ()):
                    qid, edges = planes[k]
                    keep = own
                    for a, b, c in edges:
                        keep = keep[a * x[keep] + b * y[keep] <= c]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keep), qid, np.int64)), pa.array(pid[keep])], names=["qid", "pid"])

    return index.read(answering).select("page_id", "pid", "x", "y").mapInArrow(run, "qid long, pid long"), touched


def progressive(index: Index, q, order: str = "minmax", wave: int = 4, largest: int = 256, defer: str = "bounded") -> tuple[DataFrame, int]:
    """progressive_many for one site: (answer, pages touched)."""
    answer, touched = progressive_many(index, [(0, int(q[0]), int(q[1]))], order, wave, largest, defer)
    return answer.select("pid"), touched[0]


# ---- hull over pages, probes and upkeep ----


def hull_pages(index: Index, order: str = "far", wave: int = 4) -> tuple[list[Pt], int]:
    """Hull of the indexed points: pages furthest from the middle first ('far') or as they stand ('depth'); pages strictly inside the hull so far are skipped."""
    ring: list[Pt] = []
    boxes = index.boxes
    if not boxes:
        return ring, 0
    mid = tuple(sum(b[k] + b[k + 2] for b in boxes.values()) // (2 * len(boxes)) for k in (0, 1))
    todo = sorted(boxes, key=lambda i: -box_distances(mid, boxes[i])[1]) if order == "far" else sorted(boxes)
    touched = 0
    while todo:
        chosen: list[int] = []
        while todo and len(chosen) < wave:
            i = todo.pop(0)
            x0, y0, x1, y1 = boxes[i]
            if len(ring) < 3 or any(side_of(ring, c) < 1 for c in ((x0, y0), (x0, y1), (x1, y0), (x1, y1))):
                chosen.append(i)
        if chosen:
            ring = hull_of([*ring, *(Pt(r.x, r.y, r.pid) for r in local_hulls(index.read(chosen)).collect())])
            touched += len(chosen)
            wave = min(wave * 2, 256)
    return ring, touched


Segment = tuple[Pt, Pt, Pt, tuple[Pt, ...]]


def probe(index: Index, segments: list[Segment], prune: bool = True) -> list[Pt | None]:
    """For each (left, right, away, gone) the indexed point furthest from the segment on the side of `away`, ties to the far end.

    Points in `gone` are taken as deleted. One job for all segments: each reads the pages whose bound reaches the best
    sound lower bound of a page. A page that may hold a deleted point gives no lower bound, as its box may have shrunk.
    """
    asking: dict[int, list[int]] = defaultdict(list)
    sides = []
    for k, (pl, pr, away, gone) in enumerate(segments):
        side = (turn(pl, pr, away) > 0) - (turn(pl, pr, away) < 0)
        sides.append(side)
        if side:
            bounds = {i: box_offsets(pl, pr, side, b) for i, b in index.boxes.items()}
            stale = {i for i, b in index.boxes.items() if any(b[0] <= g.x <= b[2] and b[1] <= g.y <= b[3] for g in gone)}
            floor = max((lo for i, (lo, _) in bounds.items() if lo > 0 and i not in stale), default=1) if prune else 1
            for i, (_, hi) in bounds.items():
                if hi >= floor:
                    asking[i].append(k)
    if not asking:
        return [None] * len(segments)
    plain = [((pl.x, pl.y), (pr.x, pr.y), side, sorted({g.pid for g in gone})) for (pl, pr, _, gone), side in zip(segments, sides)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[int, tuple] = {}
        for batch in batches:
            page, pid, x, y = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for i in np.unique(page).tolist():
                own = np.nonzero(page == i)[0]
                for k in asking.get(i, ()):
                    (ax, ay), (bx, by), side, gone = plain[k]
                    keep = own[~np.isin(pid[own], gone)] if gone else own
                    off = side * ((bx - ax) * (y[keep] - ay) - (by - ay) * (x[keep] - ax))
                    keep, off = keep[off > 0], off[off > 0]
                    if len(keep):
                        keep = keep[off == off.max()]
                        along = (bx - ax) * x[keep] + (by - ay) * y[keep]
                        keep = keep[along == along.max()]
                        j = keep[pid[keep].argmin()]
                        own_best = (int(off.max()), int(along.max()), -int(pid[j]), int(x[j]), int(y[j]))
                        best[k] = max(best.get(k, own_best), own_best)
        rows = [(k, *v) for k, v in best.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], pa.int64()) for c in range(6)], names=["k", "off", "along", "back", "x", "y"])

    found: list[Pt | None] = [None] * len(segments)
    top: dict[int, tuple] = {}
    rows = index.read(asking).select("page_id", "pid", "x", "y").mapInArrow(run, "k long, off long, along long, back long, x long, y long")
    for r in rows.collect():  # a row a segment and task at most
        if r.k not in top or tuple(r)[1:] > top[r.k]:
            top[r.k] = tuple(r)[1:]
            found[r.k] = Pt(r.x, r.y, -r.back)
    return found


def far_vertices(index: Index, segments: list[tuple[Pt, Pt]], away: Pt, without: Iterable[Pt] = (), prune: bool = True) -> list[Pt | None]:
    """probe for segments of one side, without some deleted points."""
    return probe(index, [(pl, pr, away, tuple(without)) for pl, pr in segments], prune)


def _close(ring: list[Pt], spot: Pt, gone: tuple[Pt, ...]) -> Generator[list[Segment], list[Pt | None], list[Pt]]:
    """The hull without one corner: yields the open segments of a level, is sent their furthest points, returns the corners."""
    k = ring.index(spot)
    found, open_segments = [], [(ring[k - 1], ring[(k + 1) % len(ring)])]
    while open_segments:
        hits = yield [(a, b, spot, gone) for a, b in open_segments]
        found += [h for h in hits if h]
        open_segments = [s for (a, b), h in zip(open_segments, hits) if h for s in ((a, h), (h, b))]
    return hull_of([*(c for c in ring if c is not spot), *found])


def delete_corners(ring: list[Pt], corners: list[Pt], index: Index, without: tuple[Pt, ...] = ()) -> dict[int, list[Pt]]:
    """The hull after each of some corners is deleted alone, by pid: the probes of one level of all of them are one job."""
    out: dict[int, list[Pt]] = {}
    todo: dict[int, Generator] = {}
    if len(ring) < 4:
        return {c.pid: hull_delta(ring, "delete", c, index, without=without) for c in corners}
    twins = _twins(index, corners, {p.pid for p in without} | {c.pid for c in corners})
    for c in corners:
        if c.pid in twins:
            out[c.pid] = [Pt(o.x, o.y, twins[c.pid]) if o is c else o for o in ring]
        else:
            todo[c.pid] = _close(ring, c, (c, *without))
    sent = dict.fromkeys(todo)
    while todo:
        asked: dict[int, list[Segment]] = {}
        for i in list(todo):
            try:
                asked[i] = todo[i].send(sent[i])
            except StopIteration as end:
                out[i] = end.value
                del todo[i]
        if asked:
            hits = iter(probe(index, [s for segments in asked.values() for s in segments]))
            sent = {i: [next(hits) for _ in segments] for i, segments in asked.items()}
    return out


def _twins(index: Index, corners: list[Pt], gone: set[int]) -> dict[int, int]:
    """The lowest other pid on the place of each corner that has one; only pages whose box holds a corner are read."""
    ids = [i for i, b in index.boxes.items() if any(b[0] <= c.x <= b[2] and b[1] <= c.y <= b[3] for c in corners)]
    if not ids:
        return {}
    at_corner = reduce(or_, [(F.col("x") == c.x) & (F.col("y") == c.y) for c in corners])
    rows = index.read(ids).where(at_corner & ~F.col("pid").isin(sorted(gone))).groupBy("x", "y").agg(F.min("pid").alias("pid")).collect()
    places = {(r.x, r.y): r.pid for r in rows}
    return {c.pid: places[c.x, c.y] for c in corners if (c.x, c.y) in places}


def hull_delta(ring: list[Pt], op: str, p: Pt, index: Index | None = None, how: str = "probe", without: Iterable[Pt] = ()) -> list[Pt]:
    """The hull after one insert or delete; a delete reads the pages (p is taken as gone there, with `without`)."""
    if op == "insert":
        return ring if side_of(ring, p) >= 0 and len(ring) > 2 else hull_of([*ring, p])
    spot = next((c for c in ring if (c.x, c.y) == (p.x, p.y)), None)
    gone = {p.pid, *(g.pid for g in without)}
    if spot is None:
        return ring
    if len(ring) >= 4 and how == "probe":
        spot = spot if spot.pid == p.pid else Pt(spot.x, spot.y, p.pid)
        return delete_corners([spot if (c.x, c.y) == (p.x, p.y) else c for c in ring], [spot], index, tuple(without))[spot.pid]
    twin = _twins(index, [p], gone)
    if twin:
        return [Pt(c.x, c.y, twin[p.pid]) if c is spot else c for c in ring]
    left = ~F.col("pid").isin(sorted(gone))
    if len(ring) < 4:
        return collect_hull(index.pages.where(left))
    k = ring.index(spot)
    pl, pr = ring[k - 1], ring[(k + 1) % len(ring)]
    planes = [(pl, spot), (spot, pr), (pr, pl)]
    x, y = F.col("x"), F.col("y")
    inside = index.pages.where(F.greatest(*[F.lit(b.y - a.y) * (x - a.x) - F.lit(b.x - a.x) * (y - a.y) for a, b in planes]) <= 0).where(left)
    return hull_of([*(c for c in ring if c is not spot), *collect_hull(inside)])


def apply_updates(pages: DataFrame, updates: DataFrame, index: Index | None = None) -> DataFrame:
    """Pages after a batch of (seq, op, pid, x, y): last op of a pid wins; inserts go to the page whose box is nearest."""
    last = updates.groupBy("pid").agg(F.max(F.struct("seq", "op", "x", "y")).alias("u")).select("pid", "u.op", "u.x", "u.y")
    kept = pages.join(last.select("pid"), "pid", "left_anti").select("page_id", "slab", "pid", "x", "y")
    boxes = directory(pages).where("level = 0")
    dx = F.greatest(F.col("xmin") - F.col("x"), F.lit(0), F.col("x") - F.col("xmax"))
    dy = F.greatest(F.col("ymin") - F.col("y"), F.lit(0), F.col("y") - F.col("ymax"))
    inserts = last.where("op = 'insert'").crossJoin(F.broadcast(boxes.select("page_id", "parent_id", "xmin", "ymin", "xmax", "ymax")))
    placed = inserts.groupBy("pid", "x", "y").agg(F.min(F.struct(dx * dx + dy * dy, "page_id", "parent_id")).alias("b"))
    return kept.union(placed.select("b.page_id", F.col("b.parent_id").alias("slab"), "pid", "x", "y"))


def open_runs(ring: list[Pt], deleted: set[int]) -> list[tuple[Pt, Pt]]:
    """The corners before and after each run of neighbouring deleted corners; two corners or more must be left."""
    n = len(ring)
    starts = [k for k in range(n) if ring[k - 1].pid not in deleted and ring[k].pid in deleted]
    ends = (next(j for j in range(k, k + n) if ring[j % n].pid not in deleted) for k in starts)
    return [(ring[k - 1], ring[j % n]) for k, j in zip(starts, ends)]


def hull_apply(ring: list[Pt], points_after: DataFrame | None, inserts: list[Pt], deleted: set[int], index: Index | None = None) -> list[Pt]:
    """The hull after a batch: inserts extend it; neighbouring deleted corners are one run, and a run is closed from the points beyond its ends.

    One scan serves all runs, and only points beyond them leave the scan. points_after are the points after the batch; with an
    index (of the points before it) instead, only pages whose boxes reach beyond a run are read. `deleted` are the pids that
    are gone from their old places, moved ones included; their new places are inserts. A twin of a deleted corner lies
    beyond its run and takes its place.
    """
    left = [c for c in ring if c.pid not in deleted]
    if len(left) == len(ring):
        return hull_of([*ring, *inserts])
    runs = open_runs(ring, deleted) if len(left) > 1 else []
    if index is not None:
        ids = [i for i, b in index.boxes.items() if not runs or any(box_offsets(a, b_, -1, b)[1] > 0 for a, b_ in runs)]
        points_after = index.read(ids).where(~F.col("pid").isin(sorted(deleted))) if ids else None
    if points_after is None:
        return hull_of([*left, *inserts])
    if runs:
        beyond = [F.lit(b.x - a.x) * (F.col("y") - a.y) - F.lit(b.y - a.y) * (F.col("x") - a.x) < 0 for a, b in runs]
        points_after = points_after.where(reduce(or_, beyond))
    return hull_of([*left, *inserts, *collect_hull(points_after)])
