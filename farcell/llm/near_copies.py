"""Near copies by the Jaccard share of word shingles, beside SimHash (operator 9) in the pipeline.

Candidates come from prefix filtering, which is exact: two shingle sets with a share of least_share or more have one of
the first n - ceil(least_share * n) + 1 shingles in common, in any order that is one for all texts. The order takes the
shingles that are rare in the whole table first (by a count of fixed size over all texts), so a passage that many texts
share gives no candidates unless it is nearly all of them. Candidates are first held against parity sketches: as many bits as sets of
these sizes may differ in are a lower bound of their difference, so no near pair goes. Those left are verified on the whole texts' shingle sets.
Texts are read where they lie: rows that a pass needs or leaves out are looked up in files by part (saved_rows), so no text is shuffled.
First every row of a key is compared with the key's row of most shared keys, and groups that this finds keep one row, again while the
rows left would make more pairs than there are keys; then all pairs of the rows that are left. So no two kept rows are near copies, every row that goes is tied to a kept one by near
copies, and a large group of near copies costs pairs in proportion to its rows.

A shingle is SHINGLE neighbouring words in lower case; a shorter text is one shingle; a text without words has no near copy.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farcell.llm.common import RowFiles, discard, free_shuffles, saved_rows, small_batches, tidy, written
from farcell.llm.graph import components

LEAST_SHARE = 0.8
SHINGLE = 5
#: Counters of the frequency table that orders shingles: its size, here and on executors, rests on nothing else.
COUNTERS = 1 << 18
#: Rounds of comparing keys with one row of theirs at most, while pairs of the rows left would outnumber the keys.
ROUNDS = 3
#: Bytes that are hashed at once.
BLOCK = 1 << 15
ORDER = "struct(doc_id is null, doc_id, row)"
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_MIX = np.array([pow(0xBF58476D1CE4E5B9, 2 * k + 1, 1 << 64) for k in range(SHINGLE)], np.uint64)
_BLANK = np.array([c in b" \t\n\x0b\x0c\r" for c in range(256)])


class Shingler:
    """Distinct hashes of a text's shingles, from prefix sums of a polynomial over its bytes."""

    def __init__(self):
        self._grow(2 * BLOCK)

    def _grow(self, n: int) -> None:
        self.up, self.down = (np.multiply.accumulate(np.append(np.uint64(1), np.full(n - 1, base, np.uint64))) for base in (_BASE, _INVERSE))

    def words(self, text: str) -> np.ndarray:
        """Hashes of a text's words, block by block: what is held besides them doesn't grow with the text."""
        raw = np.frombuffer(text.lower().encode("utf-8", "surrogatepass"), np.uint8)
        parts, start = [np.zeros(0, np.uint64)], 0
        while start < len(raw):
            end = min(len(raw), start + BLOCK)
            if end < len(raw):  # blocks end at a blank; a longer word is a block
                blank = np.nonzero(_BLANK[raw[start:end]])[0]
                at = start + int(blank[-1]) if len(blank) else None
                while at is None and end < len(raw):
                    blank = np.nonzero(_BLANK[raw[end : end + BLOCK]])[0]
                    at = end + int(blank[0]) if len(blank) else None
                    end = min(len(raw), end + BLOCK)
                end = end if at is None else at + 1
            parts.append(self._hashed(raw[start:end]))
            start = end
        return np.concatenate(parts)

    def _hashed(self, raw: np.ndarray) -> np.ndarray:
        if len(raw) >= len(self.up):
            self._grow(2 * len(raw))
        ink = np.concatenate([[False], ~_BLANK[raw], [False]])
        edge = np.nonzero(ink[1:] != ink[:-1])[0]
        begin, end = edge[::2], edge[1::2]
        if not len(begin):
            return np.zeros(0, np.uint64)
        sums = np.append(np.uint64(0), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * self.up[: len(raw)], dtype=np.uint64))
        h = (sums[end] - sums[begin]) * self.down[begin]
        h ^= h >> np.uint64(32)
        h *= np.uint64(0xD6E8FEB86659FD93)
        return h ^ h >> np.uint64(29)

    def __call__(self, text: str | None) -> np.ndarray:
        h = self.words(text or "")
        if not len(h):
            return h
        size = min(SHINGLE, len(h))
        n = len(h) - size + 1
        runs = sum((h[k : k + n] * _MIX[k] for k in range(1, size)), h[:n] * _MIX[0])
        runs ^= runs >> np.uint64(31)
        return np.unique(runs * np.uint64(0x94D049BB133111EB))


def _counter(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(40)).astype(np.int64) & (COUNTERS - 1)


def chosen(batches: Iterator[pa.RecordBatch], without: str | None = None, only: str | None = None) -> Iterator[pa.RecordBatch]:
    """Batches of (row, text) of the rows that aren't saved in `without`, or that are in `only`."""
    tidy()
    skip, take = RowFiles(without) if without else None, RowFiles(only) if only else None
    for batch in batches:
        keep = np.ones(batch.num_rows, bool)
        if skip:
            keep &= ~skip.has(batch.column(0).to_numpy())
        if take:
            keep &= take.has(batch.column(0).to_numpy())
        yield batch if keep.all() else batch.filter(pa.array(keep))


def frequencies(rows: DataFrame, without: str | None = None) -> np.ndarray:
    """How many (text, shingle) pairs fall on each counter, over all texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, total = Shingler(), np.zeros(COUNTERS, np.int64)
        for batch in chosen(batches, without):
            waiting, size = [], 0
            for t in batch.column(1):
                waiting.append(_counter(shingles(t.as_py())))
                size += len(waiting[-1])
                if size > COUNTERS:
                    total += np.bincount(np.concatenate(waiting), minlength=COUNTERS)
                    waiting, size = [], 0
            if waiting:
                total += np.bincount(np.concatenate(waiting), minlength=COUNTERS)
        at = np.nonzero(total)[0]
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], names=["counter", "n"])

    table = small_batches(rows).select("row", "text").mapInArrow(run, "counter int, n long").groupBy("counter").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(COUNTERS, np.int64)
    out[table.column(0).to_numpy()] = table.column(1).to_numpy()
    return out


def prefix_length(n: int, least_share: float) -> int:
    """Shingles of a set of n that are keys: a partner shares at least ceil(least_share * n) of them."""
    return n - int(np.ceil(least_share * n - 1e-9)) + 1


def keyed(rows: DataFrame, common: np.ndarray, least_share: float = LEAST_SHARE, without: str | None = None) -> DataFrame:
    """(row, n, at, key): the rarest shingles of every row with words, as many as the share needs; at is their place among the n."""
    rank = np.empty(COUNTERS, np.uint32)
    rank[np.argsort(common, kind="stable")] = np.arange(COUNTERS, dtype=np.uint32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler()
        for batch in chosen(batches, without):
            found, sizes = [], []
            for t in batch.column(1):
                h = shingles(t.as_py())
                sizes.append(len(h))
                found.append(h[np.lexsort((h, rank[_counter(h)]))[: prefix_length(len(h), least_share)]] if len(h) else h)
            many = np.array([len(k) for k in found], np.int64)
            at, first = np.repeat(np.arange(len(found)), many), np.cumsum(many) - many
            keys = np.concatenate(found).view(np.int64) if found else np.zeros(0, np.int64)
            place = (np.arange(len(keys)) - np.repeat(first, many)).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at)), pa.array(np.array(sizes, np.int32)[at]), pa.array(place), pa.array(keys)], names=["row", "n", "at", "key"])

    return rows.select("row", "text").mapInArrow(run, "row long, n int, at int, key long")


def met(a: DataFrame, b: DataFrame, condition: str, least_share: float, first: bool) -> DataFrame:
    """Distinct (a, b) rows that share a key, of sizes that fit; with first, only where it can be their first common key."""
    able = f"least(a.n, b.n) >= {least_share!r} * greatest(a.n, b.n) - 1e-6"
    if first:  # all that follows the key in both must be enough
        able += f" and least(a.n - a.at, b.n - b.at) >= {least_share / (1 + least_share)!r} * (a.n + b.n) - 1e-6"
    return a.alias("a").join(b.alias("b"), F.expr(f"a.key = b.key and {condition} and {able}")).select(F.col("a.row").alias("a"), F.col("b.row").alias("b")).distinct()


def sketch(hashes: np.ndarray) -> bytes:
    """A bit for the parity of the hashes that fall on it; two bits a hash or more, a power of two. Halves laid on each other give the sketch of half the size."""
    bits = max(64, 1 << (2 * len(hashes) - 1).bit_length())
    return np.packbits(np.bincount((hashes >> np.uint64(32)).astype(np.int64) & (bits - 1), minlength=bits) & 1, bitorder="little").tobytes()


def least_difference(a: bytes, b: bytes) -> int:
    """Hashes at least that only one of two sketched sets has."""
    x, y = (int.from_bytes(s, "little") for s in (a, b))
    for k in range(len(a) * 8, len(b) * 8, -1):
        if k & (k - 1) == 0:
            x = x >> k // 2 ^ x & (1 << k // 2) - 1
    for k in range(len(b) * 8, len(a) * 8, -1):
        if k & (k - 1) == 0:
            y = y >> k // 2 ^ y & (1 << k // 2) - 1
    return (x ^ y).bit_count()


def sketches(rows: DataFrame, without: str | None = None) -> DataFrame:
    """(row, n, sketch) of every row with words: n shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler()
        for batch in chosen(batches, without):
            found = [(r, len(h), sketch(h)) for r, t in zip(batch.column(0).to_pylist(), batch.column(1)) if len(h := shingles(t.as_py()))]
            yield pa.RecordBatch.from_arrays([pa.array([f[k] for f in found], kind) for k, kind in enumerate((pa.int64(), pa.int32(), pa.binary()))], names=["row", "n", "sketch"])

    return rows.select("row", "text").mapInArrow(run, "row long, n int, sketch binary")


def likely(pairs: DataFrame, drawn: DataFrame, least_share: float) -> DataFrame:
    """The pairs (a, b) that sketches don't rule out: sets with the share differ in (1 - share) / (1 + share) of their sizes' sum at most."""
    most = (1 - least_share) / (1 + least_share)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, x, y = batch.column(2).to_numpy(), batch.column(3).to_pylist(), batch.column(4).to_pylist()
            keep = [least_difference(p, q) <= most * k + 1e-6 for k, p, q in zip(n, x, y)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    a, b = (drawn.select(F.col("row").alias(k), F.col("n").alias(f"n_{k}"), F.col("sketch").alias(f"s_{k}")) for k in "ab")
    # a pair of too different sizes can't reach the share
    fit = pairs.join(a, "a").join(b, "b").where(F.least("n_a", "n_b") / F.greatest("n_a", "n_b") >= least_share)
    return fit.select("a", "b", F.expr("cast(n_a as long) + n_b"), "s_a", "s_b").mapInArrow(run, "a long, b long")


def verified(rows: DataFrame, pairs: DataFrame, drawn: DataFrame, least_share: float) -> DataFrame:
    """The pairs (a, b) of row numbers whose texts share enough shingles; drawn has the sketches of their rows."""
    spark = rows.sparkSession
    pairs = written(pairs, "near-pairs")
    free_shuffles(spark)
    if pairs.isEmpty():
        return pairs
    left = written(likely(pairs, drawn, least_share), "near-likely")
    discard(spark, pairs)
    free_shuffles(spark)
    if left.isEmpty():
        return left
    wanted = saved_rows(left.select(F.explode(F.array("a", "b")).alias("row")).distinct(), "near-wanted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler()
        for batch in chosen(batches, only=wanted):
            own = [shingles(t.as_py()).view(np.int64) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(own, pa.list_(pa.int64()))], names=["row", "own"])

    sets = written(rows.select("row", "text").mapInArrow(run, "row long, own array<long>"), "near-sets")
    a, b = (sets.select(F.col("row").alias(k), F.col("own").alias(f"own_{k}"), F.size("own").alias(f"n_{k}")) for k in "ab")
    both = left.join(a, "a").join(b, "b").withColumn("n", F.size(F.array_intersect("own_a", "own_b")))
    near = written(both.where(F.col("n") / (F.col("n_a") + F.col("n_b") - F.col("n")) >= least_share).select("a", "b"), "near-verified")
    discard(spark, left, sets)
    free_shuffles(spark)
    return near


def superseded(rows: DataFrame, links: DataFrame) -> DataFrame:
    """(gone): all rows of each linked group but the least doc_id (null last)."""
    named = rows.select("row", "doc_id").join(components(links, label="near"), F.col("row") == F.col("node"))
    first = named.groupBy("root").agg(F.expr(f"min({ORDER})").alias("first"))
    return written(named.join(first, "root").where(F.col("row") != F.col("first.row")).select(F.col("row").alias("gone")), "near-gone")


def near_copies(rows: DataFrame, least_share: float = LEAST_SHARE, without: str | None = None) -> DataFrame:
    """(gone): the rows of (row, doc_id, text) that a kept row stands for; row numbers are distinct, those saved in `without` (saved_rows) take no part."""
    spark = rows.sparkSession
    keys = keyed(rows, frequencies(rows, without), least_share, without)
    # most keys are one text's alone; what is written and compared are the others
    shared = written(keys.groupBy("key").agg(F.count(F.lit(1)).alias("many")).where("many > 1").select("key"), "near-shared")
    found = written(keys.join(shared, "key", "left_semi"), "near-keys")
    left = written(found.join(found.groupBy("row").agg(F.count(F.lit(1)).alias("links")), "row"), "near-linked")
    discard(spark, shared, found)
    free_shuffles(spark)
    drawn = written(sketches(rows, without), "near-sketches")
    linear, gone = left.count(), []
    for _ in range(ROUNDS):
        # the row of most shared keys is the likeliest to be what the others were copied from
        pivots = left.groupBy("key").agg(F.max(F.struct("links", F.expr("-row AS other"), "n")).alias("p"), F.count(F.lit(1)).alias("many")).where("many > 1")
        pivots = written(pivots.select("key", F.expr("-p.other AS row"), "p.n", F.lit(0).alias("at")), "near-pivots")
        star = met(pivots, left, "a.row <> b.row", least_share, first=False)
        gone.append(superseded(rows, verified(rows, star, drawn, least_share)))
        # a pivot has met its whole key, so it leaves the key; rows that went leave all keys
        rest = left.join(gone[-1], F.col("row") == F.col("gone"), "left_anti").join(pivots.select("key", F.col("row").alias("pivot")), "key", "left").where("pivot is null or row <> pivot")
        rest = written(rest.drop("pivot"), "near-left")
        discard(spark, left, pivots)
        left = rest
        free_shuffles(spark)
        if (left.groupBy("key").count().agg(F.sum(F.expr("count * (count - 1) / 2"))).first()[0] or 0) <= linear:
            break
    gone.append(superseded(rows, verified(rows, met(left, left, "a.row < b.row", least_share, first=True), drawn, least_share)))
    discard(spark, left, drawn)
    return reduce(DataFrame.union, gone)
