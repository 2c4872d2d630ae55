"""Token-id output (operator 3): Arrow stream files of equal-length sequences with masks, read back by position.

Documents are dealt into ranges of ascending doc_id; each range is one shard. A shard's ids, documents one after
another and an end id behind each, are cut into rows of `seq_len` ids: a fixed-size-list column for ids and one for the
mask (false on the padding that ends a shard). All batches of a shard but the last have BATCH_ROWS rows, so row r is
in batch r // BATCH_ROWS, and a memory-mapped reader reaches any position without copying. An index file beside it has
each document's place. Shard totals (one small row a shard) give the global start.

Defined results: null text is empty (its end id alone); null doc_id sorts first and stays null; repeated rows are all
written, ordered by doc_id, then text; an empty table gives no shard with rows and an empty result; other columns are
not read. Texts of any length are encoded whole; a shard holds one Arrow batch of texts at a time.
Recovery: a task writes under a name of its own and renames at its end, so a repeated task replaces its shard whole.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farcell.llm.common import filesystem, id_and_text
from farcell.llm.encode import encoder

BATCH_ROWS = 64
MANIFEST = "shard int, n_docs long, n_tokens long"
MANIFEST_FILE = "manifest.parquet"
#: Texts that are encoded in one go: bounds a worker's memory for tables of long texts.
CHUNK_CHARS = 3_000_000


def text_chunks(texts: list[str], chars: int = CHUNK_CHARS) -> Iterator[slice]:
    """Slices of the list with about `chars` characters each, one text at least."""
    begin = total = 0
    for i, text in enumerate(texts):
        if total and total + len(text) > chars:
            yield slice(begin, i)
            begin, total = i, 0
        total += len(text)
    if begin < len(texts):
        yield slice(begin, len(texts))


class _Shard:
    """Writes ids of a growing stream as rows of seq_len, and the index beside them."""

    def __init__(self, path: str, seq_len: int, id_type: pa.DataType):
        self.seq_len, self.id_type = seq_len, id_type
        self.schema = pa.schema([("ids", pa.list_(id_type, seq_len)), ("mask", pa.list_(pa.bool_(), seq_len))])
        self.fs, root = filesystem(path)
        self.fs.create_dir(root, recursive=True)
        number, own = TaskContext.get().partitionId(), uuid.uuid4().hex
        self.number, self.names = number, {k: (f"{root}/_{k}-{number:07d}-{own}", f"{root}/{k}-{number:07d}.arrow") for k in ("ids", "docs")}
        self.files = {k: self.fs.open_output_stream(names[0]) for k, names in self.names.items()}
        self.ids = pa.ipc.new_file(self.files["ids"], self.schema)
        self.docs_schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64())])
        self.docs = pa.ipc.new_file(self.files["docs"], self.docs_schema)
        self.pending: list[np.ndarray] = []
        self.held = self.n_tokens = self.n_docs = 0

    def add(self, doc_ids: list, ids: list[np.ndarray]) -> None:
        sizes = [len(x) for x in ids]
        self.docs.write_batch(pa.record_batch([pa.array(doc_ids, pa.int64()), pa.array(sizes, pa.int64())], schema=self.docs_schema))
        self.pending += ids
        self.held += sum(sizes)
        self.n_tokens += sum(sizes)
        self.n_docs += len(sizes)
        if self.held >= BATCH_ROWS * self.seq_len:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        flat, step = np.concatenate(self.pending or [np.zeros(0, np.uint32)]), BATCH_ROWS * self.seq_len
        whole = len(flat) // step * step
        for at in range(0, whole, step):
            self._rows(flat[at : at + step], step)
        rest = flat[whole:]
        if last and len(rest):
            self._rows(rest, -(-len(rest) // self.seq_len) * self.seq_len)
            rest = rest[:0]
        self.pending, self.held = [rest], len(rest)

    def _rows(self, ids: np.ndarray, room: int) -> None:
        full, mask = np.zeros(room, self.id_type.to_pandas_dtype()), np.zeros(room, bool)
        full[: len(ids)], mask[: len(ids)] = ids, True
        lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), self.seq_len) for x in (full, mask)]
        self.ids.write_batch(pa.record_batch(lists, schema=self.schema))

    def close(self) -> dict:
        self._flush(True)
        self.ids.close()
        self.docs.close()
        for k, (own, name) in self.names.items():
            self.files[k].close()
            self.fs.move(own, name)
        return {"shard": [self.number], "n_docs": [self.n_docs], "n_tokens": [self.n_tokens]}


def write_token_files(docs: DataFrame, path: str, vocabulary: str, end_id: int = 0, seq_len: int = 2048, shards: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write the shards and return (shard, n_docs, n_tokens, base), base being the ids in all shards before it.

    shards: how many; by default as many as the input has partitions, so a shard's size stays that of an input split.
    Ids are stored as uint16 where the vocabulary allows it, else as uint32.
    """
    from tokenizers import Tokenizer

    spark = docs.sparkSession
    id_type = pa.uint16() if Tokenizer.from_file(vocabulary).get_vocab_size() <= 1 << 16 else pa.uint32()
    own = id_and_text(docs, id_col, text_col).withColumn("spread", F.xxhash64("text"))
    n = shards or max(1, own.rdd.getNumPartitions())
    dealt = own.repartitionByRange(n, "doc_id", "spread").sortWithinPartitions("doc_id", "spread", "text").select("doc_id", "text")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, shard, end = encoder(vocabulary).encode, None, np.array([end_id], np.uint32)
        for batch in batches:
            doc_ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for part in text_chunks(texts):
                shard = shard or _Shard(path, seq_len, id_type)
                shard.add(doc_ids[part], [np.concatenate([np.frombuffer(x, np.uint32), end]) for x in encode(texts[part])])
        if shard:
            yield pa.RecordBatch.from_pydict(shard.close(), schema=pa.schema([("shard", pa.int32()), ("n_docs", pa.int64()), ("n_tokens", pa.int64())]))

    rows, base, found = dealt.mapInArrow(write, MANIFEST).collect(), 0, []  # a row a shard
    for shard, n_docs, n_tokens in sorted(map(tuple, rows)):
        found.append((shard, n_docs, n_tokens, base))
        base += n_tokens
    fs, root = filesystem(path)
    fs.create_dir(root, recursive=True)
    columns = list(zip(*found)) or [()] * 4
    table = pa.table({c: pa.array(x, kind) for (c, kind), x in zip((("shard", pa.int32()), ("n_docs", pa.int64()), ("n_tokens", pa.int64()), ("base", pa.int64())), columns)})
    with fs.open_output_stream(f"{root}/{MANIFEST_FILE}") as out:  # a row a shard: the files alone tell each shard's place
        pq.write_table(table, out)
    return spark.createDataFrame(found, MANIFEST + ", base long")


def read_manifest(spark: SparkSession, path: str) -> DataFrame:
    """(shard, n_docs, n_tokens, base) as written beside the shards."""
    return spark.read.schema(MANIFEST + ", base long").parquet(f"{path}/{MANIFEST_FILE}")


def _open(fs, path: str) -> pa.ipc.RecordBatchFileReader:
    from pyarrow import fs as kinds

    return pa.ipc.open_file(pa.memory_map(path) if isinstance(fs, kinds.LocalFileSystem) else fs.open_input_file(path))


def read_positions(path: str, shard: int, start: int, count: int) -> np.ndarray:
    """Ids start .. start + count of one shard by random access: only batches that hold them are touched."""
    fs, root = filesystem(path)
    reader, parts = _open(fs, f"{root}/ids-{shard:07d}.arrow"), []
    seq_len = reader.schema.field("ids").type.list_size
    step = BATCH_ROWS * seq_len
    for k in range(start // step, -(-(start + count) // step)):
        flat = reader.get_batch(k).column(0).values.to_numpy()
        parts.append(flat[max(0, start - k * step) : start + count - k * step])
    return np.concatenate(parts) if parts else np.zeros(0, np.uint32)


def read_ids(path: str, start: int, count: int) -> np.ndarray:
    """Ids start .. start + count of the whole set by random access, across shards, from the files alone."""
    fs, root = filesystem(path)
    with fs.open_input_file(f"{root}/{MANIFEST_FILE}") as f:
        table = pq.read_table(f)
    shards, sizes, bases = (table.column(c).to_numpy() for c in ("shard", "n_tokens", "base"))
    parts = [np.zeros(0, np.uint32)]
    for k in range(max(0, int(np.searchsorted(bases, start, side="right")) - 1), len(bases)):
        low, high = max(start, int(bases[k])), min(start + count, int(bases[k] + sizes[k]))
        if bases[k] >= start + count:
            break
        if low < high:
            parts.append(read_positions(path, int(shards[k]), low - int(bases[k]), high - low))
    return np.concatenate(parts)


def read_token_files(manifest: DataFrame, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, from the files alone; a task reads a shard at a time."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = filesystem(path)
        for batch in batches:
            for row in batch.to_pylist():
                shard, start = row["shard"], row["base"]
                ids, docs = _open(fs, f"{root}/ids-{shard:07d}.arrow"), _open(fs, f"{root}/docs-{shard:07d}.arrow")
                seq_len = ids.schema.field("ids").type.list_size
                at, held, flat = 0, -1, None
                for k in range(docs.num_record_batches):
                    block = docs.get_batch(k)
                    sizes, starts, sums = block.column(1).to_pylist(), [], []
                    for size in sizes:
                        crc, left = 0, size
                        starts.append(start)
                        while left:
                            at_batch, place = divmod(at, BATCH_ROWS * seq_len)
                            if at_batch != held:
                                held, flat = at_batch, ids.get_batch(at_batch).column(0).values.to_numpy()
                            some = flat[place : place + left]
                            crc, left, at, start = zlib.crc32(some.astype("<u4").tobytes(), crc), left - len(some), at + len(some), start + len(some)
                        sums.append(crc)
                    yield pa.RecordBatch.from_arrays([block.column(0), pa.array(starts, pa.int64()), block.column(1), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    n = max(1, manifest.count())
    dealt = manifest.repartitionByRange(n, "shard") if n > 1 else manifest
    return dealt.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")
