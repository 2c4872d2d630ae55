"""Best-fit packing (operator 8): planned over the histogram of lengths, then joined to documents by rank within length.

1. Every document is encoded once; documents over the limit are cut into full pieces behind one shorter first piece.
   Each piece gets its rank among pieces of its length in its own input split (a counter in the task, no shuffle).
2. Counts by (split, length) give each split's first rank; counts by length (at most `capacity` rows) go to the driver.
3. Best fit in descending order of length works on counts: bins with equal room are one group, and a group takes or
   leaves as many pieces as there are. The plan says which ranks of a length go to which run of sequences, and where.
   A length takes from a group whole or ends on it, so the plan grows with the number of lengths, not of documents.
4. Pieces join the plan by length, with their rank in the slot's range.

Defined results: null text is empty (its end id alone); rows with equal or null doc_id are packed each on its own; an
empty table gives no rows; other columns are not read; texts of any length are encoded whole.
"""

from __future__ import annotations

import bisect
import zlib
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from farcell.llm.common import give_back, id_and_text, written
from farcell.llm.encode import encoder
from farcell.llm.token_files import text_chunks

#: Characters that are encoded in one go: their words, a string each, are most of what a task needs beside the encoder.
PIECE_CHARS = 500_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, split int, nth long"


def cut(size: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document: full ones behind a first one that may be shorter."""
    if size <= capacity:
        return [(0, size)]
    first = size % capacity
    return [(0, first)] * bool(first) + [(at, capacity) for at in range(first, size, capacity)]


def encode_pieces(docs: DataFrame, vocabulary: str, end_id: int = 0, capacity: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row for each piece, with its rank `nth` among pieces of its length in its split."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()
        encode, seen, split = encoder(vocabulary).encode, Counter(), TaskContext.get().partitionId()
        end = np.array([end_id], np.uint32).tobytes()
        schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), *((c, pa.int64()) for c in ("start", "length", "ids_crc32")), ("split", pa.int32()), ("nth", pa.int64())])
        for batch in batches:
            doc_ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for part in text_chunks(texts, PIECE_CHARS):
                rows = []
                for doc_id, ids in zip(doc_ids[part], encode(texts[part])):
                    ids += end
                    for k, (start, length) in enumerate(cut(len(ids) // 4, capacity)):
                        rows.append((doc_id, k, start, length, zlib.crc32(ids[4 * start : 4 * (start + length)]), split, seen[length]))
                        seen[length] += 1
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows), schema)], schema=schema)

    return id_and_text(docs, id_col, text_col).mapInArrow(run, PIECES)


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Slots (length, first rank, end rank, first sequence, offset): rank r of the length goes to sequence first + r - first rank.

    Best fit, longest first, over groups of sequences with equal room.
    """
    slots: list[tuple[int, int, int, int, int]] = []
    groups: dict[int, list[tuple[int, int]]] = defaultdict(list)  # room -> runs of (first sequence, how many)
    rooms: list[int] = []  # rooms that have groups, ascending
    sequences = 0

    def put(room: int, first: int, many: int) -> None:
        if room and many:
            if not groups[room]:
                bisect.insort(rooms, room)
            groups[room].append((first, many))

    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            at = bisect.bisect_left(rooms, length)
            if at == len(rooms):
                # new sequences; equal pieces go on to the tightest room, which is the one just opened
                each = capacity // length
                many, over = divmod(left, each)
                for n, copies in ((many, each), (1 if over else 0, over)):
                    for k in range(copies if n else 0):
                        slots.append((length, rank, rank + n, sequences, k * length))
                        rank += n
                    put(capacity - copies * length, sequences, n)
                    sequences += n
                break
            room = rooms[at]
            first, many = groups[room].pop()
            if not groups[room]:
                rooms.pop(at)
            take = min(left, many)
            slots.append((length, rank, rank + take, first, capacity - room))
            rank, left = rank + take, left - take
            put(room, first + take, many - take)
            put(room - length, first, take)
    return slots


def pack(docs: DataFrame, vocabulary: str, end_id: int = 0, capacity: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) of every piece."""
    spark = docs.sparkSession
    pieces = written(encode_pieces(docs, vocabulary, end_id, capacity, id_col, text_col), "pieces")
    by_split = written(pieces.groupBy("length", "split").agg(F.count(F.lit(1)).alias("n")), "lengths")
    counts = {r["length"]: r["n"] for r in by_split.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # capacity rows at most
    slots = spark.createDataFrame(plan(counts, capacity), "length long, low long, high long, first long, offset long")
    before = Window.partitionBy("length").orderBy("split").rowsBetween(Window.unboundedPreceding, -1)
    bases = by_split.select("length", "split", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = pieces.join(bases, ["length", "split"]).withColumn("rank", F.col("base") + F.col("nth"))
    # The plan is bounded by the capacity (see plan), so it may be broadcast at any input size.
    placed = ranked.alias("p").join(F.broadcast(slots).alias("s"), F.expr("p.length = s.length and p.rank >= s.low and p.rank < s.high"))
    return placed.select("p.doc_id", "p.piece", "p.start", "p.length", "p.ids_crc32", F.expr("s.first + p.rank - s.low").alias("sequence_id"), "s.offset")
