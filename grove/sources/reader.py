"""A Python data source over stored element tables: a partition is a file of one tag's stream."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from grove.model import ELEMENTS


class _File(InputPartition):
    def __init__(self, tag: str, path: str):
        self.tag, self.path = tag, path


class StreamReader(DataSourceReader):
    def __init__(self, options):
        import pyarrow.fs as pafs

        path = options["path"]
        self.fs, self.root = pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)
        self.tags = set(options["tags"].split(",")) if options.get("tags") else None

    def partitions(self):
        import pyarrow.fs as pafs

        files = [f for f in self.fs.get_file_info(pafs.FileSelector(self.root, recursive=True)) if f.path.endswith(".parquet")]
        found = [(f.path.rsplit("/tag=", 1)[1].split("/")[0], f.path) for f in sorted(files, key=lambda f: f.path)]
        return [_File(t, p) for t, p in found if self.tags is None or t in self.tags]

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.parquet as pq

        names = [f.split()[0] for f in ELEMENTS.split(", ")]
        with self.fs.open_input_file(partition.path) as f:
            for b in pq.ParquetFile(f).iter_batches(10_000, columns=[n for n in names if n != "tag"]):
                yield pa.RecordBatch.from_arrays([pa.array([partition.tag] * b.num_rows) if n == "tag" else b.column(n) for n in names], names)


class StreamSource(DataSource):
    """Options: path of a table written by write_elements, tags (comma-separated; all if absent)."""

    @classmethod
    def name(cls):
        return "grove_streams"

    def schema(self):
        return ELEMENTS

    def reader(self, schema):
        return StreamReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(StreamSource)
