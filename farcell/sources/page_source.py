"""Page files as a data source: spark.read.format("farcell_pages"), with box filters that skip whole pages.

A folder holds Parquet parts written by save_pages, one row group a page, so a part's row-group statistics are its
directory. Each part is one partition; comparisons on x and y are tested against statistics before a page is read.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThanOrEqual, InputPartition, LessThanOrEqual

SCHEMA = "page_id long, slab long, pid long, x long, y long"


def save_pages(pages: DataFrame, path: str) -> None:
    """Pages as Parquet, sorted by page, partitioned by slab."""
    pages.repartition("slab").sortWithinPartitions("page_id").write.mode("overwrite").parquet(path)


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.bounds = path, {}

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, (GreaterThanOrEqual, LessThanOrEqual)) and f.attribute[-1] in ("x", "y"):
                self.bounds.setdefault(f.attribute[-1], []).append((isinstance(f, GreaterThanOrEqual), f.value))
            yield f  # Spark tests rows again

    def partitions(self):
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        found = system.get_file_info(fs.FileSelector(root, recursive=True))
        return [InputPartition(f.path) for f in sorted(found, key=lambda f: f.path) if f.path.endswith(".parquet")] or [InputPartition("")]

    def read(self, partition) -> Iterator:
        import pyarrow.parquet as pq
        from pyarrow import fs

        if not partition.value:
            return
        system = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        with system.open_input_file(partition.value) as source:
            file = pq.ParquetFile(source)
            columns = {file.metadata.schema.column(i).name: i for i in range(file.metadata.num_columns)}
            for group in range(file.metadata.num_row_groups):
                meta, keep = file.metadata.row_group(group), True
                for name, tests in self.bounds.items():
                    stats = meta.column(columns[name]).statistics
                    if stats is not None and stats.has_min_max:
                        keep &= all(stats.max >= v if at_least else stats.min <= v for at_least, v in tests)
                if keep:
                    yield from file.read_row_group(group, columns=["page_id", "slab", "pid", "x", "y"]).to_batches()


class PageSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "farcell_pages"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> _Reader:
        return _Reader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(PageSource)
