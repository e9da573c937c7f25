"""A data source that reads an index folder as a table: ``spark.read.format("packdex_index").option("table", ...).load(path)``."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from packdex.sources.tables import ENTRIES, SCHEMAS

_TABLES = {"entries": ENTRIES, "vocab": SCHEMAS["vocabulary"]}


class IndexSource(DataSource):
    """Options: ``path`` of the index, and ``table``, entries (the default) or vocab. A file is a partition."""

    @classmethod
    def name(cls) -> str:
        return "packdex_index"

    def schema(self) -> StructType:
        return _TABLES[self.options.get("table", "entries")]

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(f"{self.options['path'].rstrip('/')}/{self.options.get('table', 'entries')}", schema.names)


class _Reader(DataSourceReader):
    def __init__(self, path: str, columns: list[str]):
        self.path, self.columns = path, columns

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(self.path if "://" in self.path or self.path.startswith("file:") else f"file://{self.path}")
        found = store.get_file_info(fs.FileSelector(root, recursive=True))
        return [InputPartition(f.path) for f in found if f.path.endswith(".parquet")]

    def read(self, partition: InputPartition):
        import pyarrow.parquet as pq
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(self.path if "://" in self.path or self.path.startswith("file:") else f"file://{self.path}")
        with store.open_input_file(partition.value) as f:
            for batch in pq.ParquetFile(f).iter_batches(columns=self.columns):
                yield batch.select(self.columns)
