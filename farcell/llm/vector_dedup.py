"""Embedding near-dedup (operator 7): subspace pigeonhole join.

Unit vectors are turned by one fixed random rotation, which spreads a difference evenly over coordinates, and cut into
blocks of BLOCK_DIMS. cosine >= c means squared distance <= 2 - 2c, so in some block of m of the D coordinates the
squared distance is within m / D of that: the block's budget. Each block is range-joined on its own: a grid on its
first coordinates (cell side: twice the budget's radius; more coordinates, up to all of the block, as the largest label
has more vectors, see grid_dims); a row is stored in its cell and probes the cells its ball touches, of the two
directions of a pair only the later cell. The join itself checks the block's budget over all its coordinates. The union
of block candidates is verified by cosine in double precision on the given vectors, scaled by a power of two so that
neither very small nor very large components under- or overflow.

Equal vectors under one label are one class before all this; links count a class's copies.
Defined results: null or zero vectors, vectors with null or non-finite components and rows with null labels link with
nothing; vectors of different lengths don't link; repeated rows and ids are vectors each; null vec_id takes part and never gives
a component its id while another can; empty tables give no rows; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from farcell.llm.common import written
from farcell.llm.graph import components

BLOCK_DIMS = 8
#: (vectors of the largest label, grid coordinates of a block): more cells cost each row more probes, fewer cells more comparisons.
GRID = ((50_000, 4), (500_000, 6))
#: Slack on squared distances for rounding of rotated coordinates (kept as 32-bit floats in the join).
SLACK = 1e-5


def rotation(dims: int, seed: int = 7) -> np.ndarray:
    """A fixed random orthogonal matrix."""
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dims, dims)))
    return q * np.sign(np.diag(r))


def grid_dims(largest: int) -> int:
    """Grid coordinates for a largest group of so many vectors: the answer is the same for any, the cost is not."""
    return next((dims for most, dims in GRID if largest <= most), BLOCK_DIMS)


def _cells(y: np.ndarray, radius: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Own cells of rows, and (row, cell) of later or own cells whose box the row's ball touches."""
    n, k, side = *y.shape, 2 * radius
    home = np.floor(y / side).astype(np.int64)
    place = y - home * side
    costs = np.stack([place**2, np.zeros_like(place), (side - place) ** 2], axis=2)  # of a step back, none, and ahead
    row, cost, steps, led = np.arange(n), np.zeros(n), np.zeros((n, 0), np.int64), np.zeros(n, bool)
    for d in range(k):
        now = cost[:, None] + costs[row, d]
        keep = now <= radius**2
        keep[:, 0] &= led  # the first step off the own cell goes ahead
        at, step = np.nonzero(keep)
        row, cost, led = row[at], now[at, step], led[at] | (step == 2)
        steps = np.concatenate([steps[at], step[:, None] - 1], axis=1)
    return home, row, home[row] + steps


def _mix(cells: np.ndarray) -> np.ndarray:
    h = np.zeros(len(cells), np.uint64)
    for c in cells.T.astype(np.uint64):
        h = (h ^ c) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    return h.view(np.int64)


def block_rows(classes: DataFrame, limit: float, grid: int = BLOCK_DIMS) -> DataFrame:
    """Stored and probing rows of every block for (rep, grp, vector): limit is the squared distance of unit vectors."""
    fields = ", ".join(f"y{k} float" for k in range(BLOCK_DIMS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            reps, groups = batch.column(0), batch.column(1).to_numpy()
            for at in range(0, len(reps), 1024):
                rows = [np.array(v.values.to_numpy(zero_copy_only=False)) for v in batch.column(2)[at : at + 1024]]
                for dims in sorted({len(r) for r in rows}):
                    pick = np.array([i for i, r in enumerate(rows) if len(r) == dims])
                    x = np.stack([rows[i] for i in pick])
                    # as below: components may be too small or too large to be squared
                    x = x / np.exp2(np.floor(np.log2(np.abs(x).max(axis=1, keepdims=True))))
                    x = x / np.linalg.norm(x, axis=1, keepdims=True) @ rotation(dims)
                    ids, grp = reps.take(pa.array(at + pick)).to_numpy(), groups[at + pick]
                    for block, low in enumerate(range(0, dims, BLOCK_DIMS)):
                        y = x[:, low : low + BLOCK_DIMS]
                        radius = np.sqrt(limit * y.shape[1] / dims + SLACK)
                        home, probe, cell = _cells(y[:, :grid], radius)
                        full = np.zeros((len(y), BLOCK_DIMS), np.float32)
                        full[:, : y.shape[1]] = y
                        for r, c, probes in ((np.arange(len(y)), home, False), (probe, cell, True)):
                            yield pa.RecordBatch.from_arrays(
                                [pa.array(grp[r]), pa.array(np.full(len(r), block, np.int32)), pa.array(_mix(c)), pa.array(ids[r]), pa.array(np.full(len(r), probes)), pa.array(np.full(len(r), radius**2 + SLACK)), *(pa.array(full[r, k]) for k in range(BLOCK_DIMS))],
                                names=["grp", "block", "cell", "rep", "probes", "budget", *(f"y{k}" for k in range(BLOCK_DIMS))],
                            )

    return classes.select("rep", "grp", "vector").mapInArrow(run, f"grp long, block int, cell long, rep long, probes boolean, budget double, {fields}")


#: The power of two below a vector's largest component: division by it is exact. Kept as a column, so that it is found once a vector.
SCALE = "pow(2D, floor(log2(array_max(transform(vector, y -> abs(y))))))"


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def near_vectors(table: DataFrame, least_cosine: float = 0.98, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row."""
    rows = table.select(table[id_col].cast("long").alias("vec_id"), table[vector_col].cast("array<double>").alias("vector"), table[label_col].cast("string").alias("label"))
    usable = F.expr("label is not null and vector is not null and size(vector) > 0 and forall(vector, x -> x is not null and not isnan(x) and abs(x) < double('Infinity')) and exists(vector, x -> x <> 0)")
    # null tests are folded into a boolean that is never null
    rows = written(rows.withColumn("ok", F.coalesce(usable, F.lit(False))).withColumn("grp", F.xxhash64("label", F.size("vector"))).withColumn("mark", F.xxhash64("vector")), "vectors")
    good = rows.where("ok")
    # class numbers don't rest on vec_id, which may be null or repeated
    classes = good.groupBy("label", "grp", "mark", "vector").agg(F.min("vec_id").alias("least"), F.count(F.lit(1)).alias("copies"))
    classes = written(classes.withColumn("rep", F.monotonically_increasing_id()).withColumn("scale", F.expr(SCALE)), "vector-classes")
    largest = classes.groupBy("grp").count().agg(F.max("count")).first()[0] or 0
    blocks = written(block_rows(classes, 2 - 2 * least_cosine, grid_dims(largest)), "blocks")
    p, s = blocks.where("probes").alias("p"), blocks.where("not probes").alias("s")
    gap = " + ".join(f"(p.y{k} - s.y{k}) * (p.y{k} - s.y{k})" for k in range(BLOCK_DIMS))
    met = p.join(s, F.expr(f"p.grp = s.grp and p.block = s.block and p.cell = s.cell and p.rep <> s.rep and {gap} <= p.budget"))
    pairs = met.select(F.least("p.rep", "s.rep").alias("a"), F.greatest("p.rep", "s.rep").alias("b")).distinct()
    kept = classes.select("rep", "label", "copies", F.expr("transform(vector, x -> x / scale)").alias("vector"))
    kept = kept.withColumn("norm", F.sqrt(_dot(F.col("vector"), F.col("vector"))))  # one at least, as the largest component is
    a, b = kept.alias("x"), kept.alias("y")
    cosine = _dot(F.col("x.vector"), F.col("y.vector")) / (F.col("x.norm") * F.col("y.norm"))
    links = pairs.join(a, F.expr("a = x.rep")).join(b, F.expr("b = y.rep")).where(F.expr("x.label = y.label") & ~F.isnan(cosine) & (cosine >= least_cosine))
    links = written(links.select("a", "b", F.col("x.copies").alias("na"), F.col("y.copies").alias("nb")), "vector-links")
    degree = links.select(F.col("a").alias("rep"), F.col("nb").alias("n")).union(links.select("b", "na")).groupBy("rep").agg(F.sum("n").alias("others"))
    roots = components(links, label="vectors").withColumnRenamed("node", "rep")
    rooted = classes.select("rep", "label", "mark", "vector", "least", "copies").join(degree, "rep", "left").join(roots, "rep", "left")
    rooted = written(rooted.withColumn("root", F.coalesce("root", "rep")), "vector-roots")
    ids = rooted.groupBy("root").agg(F.min("least").alias("found"))
    named = rooted.join(ids, "root").select(F.col("label").alias("l"), F.col("mark").alias("m"), F.col("vector").alias("v"), (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("links"), "found")
    named = written(named, "vector-named")
    joined = rows.join(named, (rows.ok) & (rows.mark == named.m) & (rows.label == named.l) & (rows.vector == named.v), "left")
    component = F.coalesce("found", "vec_id")
    return joined.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(True)).alias("kept"))


def sql(least_cosine: float = 0.98) -> str:
    """The same in SQL, all pairs of a label compared."""
    return f"""
WITH RECURSIVE v AS (
  SELECT row_number() OVER () AS rid, vec_id, embedding::DOUBLE[] AS e, label,
    label IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
      AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0 AS ok
  FROM embeddings
), good AS (SELECT * EXCLUDE e, list_transform(e, lambda x: x / pow(2, floor(log2(list_max(list_transform(e, lambda y: abs(y))))))) AS e FROM v WHERE ok), links AS (
  SELECT a.rid AS a, b.rid AS b FROM good a JOIN good b ON a.label = b.label AND a.rid <> b.rid AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= {least_cosine}
), reach(rid, other) AS (SELECT rid, rid FROM v UNION SELECT r.rid, l.b FROM reach r JOIN links l ON r.other = l.a
), least AS (SELECT r.rid, min(v.vec_id) AS component_id FROM reach r JOIN v ON v.rid = r.other GROUP BY r.rid
), degree AS (SELECT a AS rid, count(*) AS n FROM links GROUP BY a)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, coalesce(vec_id = component_id, true) AS kept
FROM v JOIN least USING (rid) LEFT JOIN degree USING (rid)
"""
