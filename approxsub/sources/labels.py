"""A Python data source over saved label sets: ``spark.read.format("approx_labels").option("path", folder).load()``."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class LabelSource(DataSource):
    """Rows ``q, delta, c`` of a label folder written by ``save_labels``; one partition a file."""

    @classmethod
    def name(cls) -> str:
        return "approx_labels"

    def schema(self) -> str:
        return "q string, delta int, c long"

    def reader(self, schema) -> DataSourceReader:
        return LabelReader(self.options["path"], self.options.get("delta"))


class LabelReader(DataSourceReader):
    def __init__(self, path: str, delta: str | None):
        self.path, self.delta = path, None if delta is None else int(delta)

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        found = store.get_file_info(fs.FileSelector(root, recursive=True))
        return [InputPartition(f.path) for f in found if f.path.endswith(".parquet")]

    def read(self, partition: InputPartition) -> Iterator:
        import pyarrow.compute as pc
        import pyarrow.parquet as pq
        from pyarrow import fs

        store = fs.FileSystem.from_uri(self.path)[0] if "://" in self.path else fs.LocalFileSystem()
        table = pq.read_table(partition.value, filesystem=store, columns=["q", "delta", "c"])
        if self.delta is not None:
            table = table.filter(pc.equal(table.column("delta"), self.delta))
        yield from table.to_batches()


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LabelSource)


def save_labels(base_rows, path: str) -> None:
    base_rows.select("q", "delta", "c").write.mode("overwrite").parquet(path)
