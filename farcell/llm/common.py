"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import ctypes
import sys
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: spark.checkpoint.dir; where it is unset one of our own, under a local master alone."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        if spark.sparkContext.getCheckpointDir() is None:
            spark.sparkContext.setCheckpointDir(found)
        return found.rstrip("/")
    have = spark.sparkContext.getCheckpointDir()
    if have is None:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        have = "file://" + tempfile.mkdtemp(prefix="farcell-")
        spark.sparkContext.setCheckpointDir(have)
        have = spark.sparkContext.getCheckpointDir()
    return have.rstrip("/")


_MADE: set[str] = set()


def scratch(spark: SparkSession, label: str) -> str:
    """A new folder name under the shared folder."""
    path = f"{shared_dir(spark)}/farcell-{label}-{uuid.uuid4().hex}"
    _MADE.add(path)
    return path


def remove_scratch(spark: SparkSession) -> int:
    """Deletes the folders that this process has made, and says how many. Call it when no frame that reads them is needed any more."""
    jvm, n = spark.sparkContext._jvm, 0
    while _MADE:
        path = jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        n += path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    return n


def written(df: DataFrame, label: str) -> DataFrame:
    """df, written once as Parquet in the shared folder and read again: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = scratch(spark, label)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(spark: SparkSession, *tables: DataFrame) -> None:
    """Deletes written tables that nothing reads any more: all that was made from them is written itself."""
    for table in tables:
        path = table._scratch_path
        _MADE.discard(path)
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def free_shuffles(spark: SparkSession) -> None:
    """Has Spark delete the shuffle files of queries that are done. It does so when the driver's collector finds their plans
    unreachable, which a driver of much free memory may not come to for the whole run; what is in use stays."""
    spark.sparkContext._jvm.System.gc()


def free_heaps(spark: SparkSession) -> None:
    """Has each executor's JVM collect its garbage, after which it gives the heap that it does not need back to the system; a heap
    that shuffles have filled stays in memory else, beside the Python workers of all that follows. One task an executor, which the
    scheduler deals to idle executors in turn; where others run, an executor may be left out."""
    n = max(1, spark.sparkContext._jsc.sc().getExecutorMemoryStatus().size() - 1)  # the driver is counted, too
    spark.range(0, n, 1, n).select(F.java_method(F.lit("java.lang.System"), F.lit("gc"))).collect()


def filesystem(path: str):
    """(file system, path in it) for a folder that tasks read and write themselves."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


#: Row numbers of monotonically_increasing_id have their part of the table above this bit.
PART_BITS = 33


def saved_rows(numbers: DataFrame, label: str) -> str:
    """A new folder with the row numbers of a frame's one column, a sorted file for each part of the table that they number.

    A task that reads texts looks up its own part's file (RowFiles), so choosing rows moves row numbers, never texts.
    """
    path = scratch(numbers.sparkSession, label)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = filesystem(path)
        fs.create_dir(root, recursive=True)

        def save(part: int, found: list[np.ndarray]) -> None:
            own = f"{root}/_{part}-{uuid.uuid4().hex}"
            with fs.open_output_stream(own) as out:
                for rows in found:
                    out.write(rows.astype("<i8").tobytes())
            fs.move(own, f"{root}/{part}")  # a repeated task replaces the file whole

        last, held = None, []
        for batch in batches:  # ascending, so a part's rows follow one another
            rows = batch.column(0).to_numpy()
            for own in np.split(rows, np.nonzero(np.diff(rows >> PART_BITS))[0] + 1):
                if len(own):
                    if last is not None and int(own[0]) >> PART_BITS != last:
                        save(last, held)
                        held = []
                    last = int(own[0]) >> PART_BITS
                    held.append(own)
            yield pa.RecordBatch.from_pydict({"n": pa.array([len(rows)], pa.int64())})
        if held:
            save(last, held)

    rows = numbers.toDF("row").where("row is not null").repartition(F.shiftright("row", PART_BITS)).sortWithinPartitions("row")
    rows.mapInArrow(run, "n long").agg(F.sum("n")).collect()
    return path


class RowFiles:
    """Looks rows up in a folder of saved_rows; it holds one part's numbers at a time."""

    def __init__(self, path: str):
        self.fs, self.root = filesystem(path)
        self.part, self.rows = None, np.zeros(0, np.int64)

    def _of(self, part: int) -> np.ndarray:
        if part != self.part:
            name = f"{self.root}/{part}"
            self.part, self.rows = part, np.zeros(0, np.int64)
            if self.fs.get_file_info(name).is_file:
                with self.fs.open_input_stream(name) as f:
                    self.rows = np.frombuffer(f.read(), "<i8")
        return self.rows

    def has(self, rows: np.ndarray) -> np.ndarray:
        """Whether each row number is a saved one."""
        parts, out = rows >> PART_BITS, np.zeros(len(rows), bool)
        for part in np.unique(parts):
            at, own = np.nonzero(parts == part)[0], self._of(int(part))
            if len(own):
                place = np.minimum(np.searchsorted(own, rows[at]), len(own) - 1)
                out[at] = own[place] == rows[at]
        return out


def without_rows(df: DataFrame, saved: str, row: str) -> DataFrame:
    """df without the rows whose number (column row) is saved."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tidy()
        files = RowFiles(saved)
        for batch in batches:
            yield batch.filter(pa.array(~files.has(batch.column(batch.schema.get_field_index(row)).to_numpy())))

    return small_batches(df).mapInArrow(run, df.schema)


def tidy() -> None:
    """Gives back what tasks of other operators left in this Python worker: Spark keeps workers, and so their caches and free lists."""
    if encode := sys.modules.get("farcell.llm.encode"):
        encode.forget()
    give_back()


def give_back() -> None:
    """Gives memory that is free in this process back to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # only the GNU library has it
        pass


def fresh(df: DataFrame, wish: str) -> str:
    """A column name that df does not have (names compare without case)."""
    have, name = {c.lower() for c in df.columns}, wish
    while name.lower() in have:
        name = "_" + name
    return name


def text_of(df: DataFrame, column: str = "text") -> Column:
    """The text column as a string; null counts as empty."""
    return F.coalesce(df[column].cast("string"), F.lit(""))


#: Rows that an Arrow batch of texts has at most: bounds the memory of Python workers and of the JVM beside them.
BATCH_ROWS = 1000


def small_batches(df: DataFrame) -> DataFrame:
    """df, in a session whose Arrow batches have BATCH_ROWS rows at most (a setting that may change at run time)."""
    conf, key = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(key)) <= BATCH_ROWS:
        conf.set(key, str(BATCH_ROWS))
    return df


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) alone, so that other columns and their names cannot matter; null text becomes empty."""
    return small_batches(docs).select(docs[id_col].cast("long").alias("doc_id"), text_of(docs, text_col).alias("text"))


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{table}.parquet")


def widened(schema: StructType, **added: str) -> StructType:
    """A new schema with more fields, given as name=type."""
    return StructType([*schema.fields, *(f for name, kind in added.items() for f in StructType.fromDDL(f"`{name}` {kind}").fields)])
