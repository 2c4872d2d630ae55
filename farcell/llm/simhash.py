"""SimHash near-dedup (operator 9) with Golay-code fuzzy keys.

Fingerprint: 64 bits over all word shingles of the whole text. Equal fingerprints are one class; classes link at
MAX_BITS or fewer differing bits. To find such pairs exactly, a fingerprint is cut into three segments, each read as a
word of the perfect binary Golay code of length 23 (shorter segments are padded with zeros). Decoding gives a 12-bit
codeword index; a segment and its 23 neighbours at one bit decode to at most a few indices, so a segment with one
wrong bit meets the other's index. By pigeonhole three wrong bits over three segments are either
  - one segment right and another with at most one wrong bit: key (right segment, index of the other), or
  - one wrong bit in each: key of all three indices, where one side varies two segments and the other side the third.
Probing sides emit the neighbours' indices, stored sides their own, so every linked pair meets in some key, and keys
keep 33 bits or more. Pairs that meet are verified by counting bits inside the join.

Defined results: null text is empty, its fingerprint is zero; all rows with one fingerprint share a component; rows
with null doc_id take part and never give a component its id while another row can; an empty table gives no rows;
other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farcell.llm.common import fresh, id_and_text, saved_rows, small_batches, tidy, widened, without_rows, written
from farcell.llm.graph import components
from farcell.llm.near_copies import near_copies

MAX_BITS = 3
SHINGLE = 3
SEED = 42
#: Shingles whose bits are counted at once.
BLOCK = 1 << 15
#: Segment widths of a fingerprint, from its lowest bit.
SEGMENTS = (22, 21, 21)
# Fixed value: generator polynomial of the binary Golay code of length 23.
GOLAY_GENERATOR = 0xC75


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """The fingerprint as an unsigned number; bits are set where over half of the shingles' hashes have them."""
    from xxhash import xxh64_intdigest as digest

    words = text.encode("utf-8", "surrogatepass").lower().split()  # both in ASCII alone
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    runs = zip(*(words[k:] for k in range(shingle))) if n > 1 or len(words) == shingle else iter([words])
    counts, left = np.zeros(64, np.int64), n
    while left:
        block = np.fromiter((digest(b" ".join(run), SEED) for run, _ in zip(runs, range(min(left, BLOCK)))), np.uint64, min(left, BLOCK))
        left -= len(block)
        counts += np.unpackbits(block.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, bits): bits is the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bits = np.array([fingerprint(x.as_py(), shingle) for x in batch.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(bits)], names=["doc_id", "bits"])

    return id_and_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, bits long")


class Golay:
    """Nearest-codeword indices of 23-bit words, in whole arrays."""

    def __init__(self):
        def remainder(word: int) -> int:
            for at in range(22, 10, -1):
                if word >> at & 1:
                    word ^= GOLAY_GENERATOR << (at - 11)
            return word

        one = np.array([remainder(1 << k) for k in range(23)], np.int64)
        self.error = np.zeros(1 << 11, np.int64)  # syndrome to error, of up to three bits
        for i in range(24):
            for j in range(i, 24):
                for k in range(j, 24):
                    bits = sorted({x for x in (i, j, k) if x < 23})
                    self.error[np.bitwise_xor.reduce(one[bits]) if bits else 0] = sum(1 << x for x in bits)
        self.syndrome = []
        for low in (0, 8, 16):
            table = np.zeros(256, np.int64)
            for k in range(8):
                if low + k < 23:
                    table[(np.arange(256) >> k & 1) == 1] ^= one[low + k]
            self.syndrome.append(table)
        self.flips = np.array([0, *(1 << k for k in range(23))], np.int64)

    def index(self, words: np.ndarray) -> np.ndarray:
        s = self.syndrome[0][words & 255] ^ self.syndrome[1][words >> 8 & 255] ^ self.syndrome[2][words >> 16]
        return (words ^ self.error[s]) >> 11

    def near(self, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, index): the distinct indices of each word and its neighbours at one bit."""
        all_of = np.sort(self.index(words[:, None] ^ self.flips[None, :]), axis=1)
        new = np.ones(all_of.shape, bool)
        new[:, 1:] = all_of[:, 1:] != all_of[:, :-1]
        rows, _ = np.nonzero(new)
        return rows, all_of[new]


def fuzzy_keys(bits: np.ndarray, golay: Golay, probes: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, key) arrays of the probing or of the stored side. A key begins with its table's number in bits 48 and up."""
    words, at, unsigned = [], 0, bits.view(np.uint64)
    for width in SEGMENTS:
        words.append((unsigned >> np.uint64(at) & np.uint64((1 << width) - 1)).astype(np.int64))
        at += width
    rows, own = np.arange(len(bits)), [golay.index(w) for w in words]
    near = [golay.near(w) if probes or k == 1 else None for k, w in enumerate(words)]
    table = 0
    for i in range(3):
        for j in range(3):
            if i != j:
                head = (table << 48) + (words[i] << 12)
                yield (near[j][0], head[near[j][0]] + near[j][1]) if probes else (rows, head + own[j])
                table += 1
    head = np.int64(table << 48)
    if not probes:
        rb, ib = near[1]
        yield rb, head + (own[0][rb] << 24) + (ib << 12) + own[2][rb]
        return
    (ra, ia), (rc, ic) = near[0], near[2]
    # every index of segment 0 with every index of segment 2 of the same row
    n_c = np.bincount(rc, minlength=len(bits))
    first_c = np.concatenate([[0], np.cumsum(n_c)])[:-1]
    pair = np.repeat(np.arange(len(ra)), n_c[ra])
    step = np.arange(len(pair)) - np.repeat(np.cumsum(n_c[ra]) - n_c[ra], n_c[ra])
    r = ra[pair]
    yield r, head + (ia[pair] << 24) + (own[1][r] << 12) + ic[first_c[r] + step]


def near_pairs(classes: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(a, b), a < b: all pairs of distinct fingerprints in column `bits` that differ in max_bits (three at most) or fewer."""
    if max_bits > 3:
        raise ValueError("the keys are exact for three differing bits or fewer")

    def side(probes: bool) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            golay = Golay()
            for batch in batches:
                every = batch.column(0).to_numpy()
                for at in range(0, len(every), 2048):
                    bits = every[at : at + 2048]
                    for rows, keys in fuzzy_keys(bits, golay, probes):
                        yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(bits[rows])], names=["key", "bits"])

        return classes.select("bits").mapInArrow(run, "key long, bits long")

    # each side is made where it is shuffled: keys are many times the fingerprints and are not written besides
    p, s = side(True).alias("p"), side(False).alias("s")
    met = p.join(s, F.expr(f"p.key = s.key and p.bits < s.bits and bit_count(p.bits ^ s.bits) <= {max_bits}"))
    return met.select(F.col("p.bits").alias("a"), F.col("s.bits").alias("b")).distinct()


def group_names(rows: DataFrame, max_bits: int = MAX_BITS) -> DataFrame:
    """(bits, component_id) of every distinct fingerprint of (doc_id, bits)."""
    classes = written(rows.groupBy("bits").agg(F.min("doc_id").alias("least")), "classes")
    roots = components(near_pairs(classes, max_bits), label="simhash")
    rooted = classes.join(roots, classes.bits == roots.node, "left").select("bits", "least", F.coalesce("root", "bits").alias("root"))
    rooted = written(rooted, "rooted")
    ids = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    return written(rooted.join(ids, "root").select("bits", "component_id"), "named")


def near_groups(docs: DataFrame, max_bits: int = MAX_BITS, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint, component_id) of every row."""
    rows = written(fingerprints(docs, shingle, id_col, text_col), "fingerprints")
    named = group_names(rows, max_bits)
    # a fingerprint may hold a third of all rows: adaptive execution splits that side, the other has one row for it
    return rows.join(named, "bits").select("doc_id", F.lower(F.lpad(F.hex("bits"), 16, "0")).alias("fingerprint"), "component_id")


def one_of_each_group(docs: DataFrame, max_bits: int = MAX_BITS, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text", least_share: float | None = None) -> DataFrame:
    """One row of each group, with all its columns: the least doc_id (null last), of repeated ids the first read.

    With least_share, of the rows that are left one of each group of near copies by shared five-word shingles (near_copies).

    Rows get a number of their own, written with them, as ids may repeat; only numbers and fingerprints are grouped, and
    rows go by their part's file of numbers (saved_rows), so no text is shuffled at any size.
    """
    bits, row = fresh(docs, "bits_"), fresh(docs, "row_")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tidy()
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(text_col))
            found = np.array([fingerprint(x.as_py() or "", shingle) for x in texts], np.uint64).view(np.int64)
            yield batch.append_column(bits, pa.array(found))

    cast = small_batches(docs).withColumn(text_col, docs[text_col].cast("string"))
    marked = written(cast.mapInArrow(run, widened(cast.schema, **{bits: "long"})).withColumn(row, F.monotonically_increasing_id()), "marked")
    rows = marked.select(F.col(id_col).cast("long").alias("doc_id"), F.col(bits).alias("bits"), F.col(row).alias("row"))
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "row")
    first = rows.groupBy("bits").agg(F.min(order).alias("first"))
    classes = written(first, "classes")
    roots = components(near_pairs(classes, max_bits), label="simhash")
    named = classes.join(roots, classes.bits == roots.node, "left").groupBy(F.coalesce("root", "bits")).agg(F.min("first").alias("first"))
    kept = named.select(F.col("first.row").alias("kept"))
    gone = written(rows.join(kept, F.col("row") == F.col("kept"), "left_anti").select(F.col("row").alias("gone")), "gone")
    if least_share is not None:
        gone = gone.union(near_copies(marked.select(F.col(row).alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), least_share, saved_rows(gone, "gone-rows")))
    return without_rows(marked, saved_rows(gone, "all-gone"), row).drop(bits, row)
