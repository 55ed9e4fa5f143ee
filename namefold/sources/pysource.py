"""A data source in Python: assertions from the rows of a table, one partition a row group."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RowGroup(InputPartition):
    """One row group of one file."""

    def __init__(self, path: str, group: int):
        self.path, self.group = path, group


class AssertionReader(DataSourceReader):
    """Reads (key name, nation) rows as located-in assertions."""

    def __init__(self, options: dict):
        self.path, self.kind = options["path"], options.get("kind", "located")

    def partitions(self):
        import pyarrow.fs as fs
        import pyarrow.parquet as pq

        store, base = fs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path}")
        found = store.get_file_info(fs.FileSelector(base)) if store.get_file_info(base).type == fs.FileType.Directory else [store.get_file_info(base)]
        return [RowGroup(f.path, g) for f in found if f.path.endswith(".parquet") for g in range(pq.ParquetFile(f.path, filesystem=store).num_row_groups)]

    def read(self, partition: RowGroup):
        import pyarrow as pa
        import pyarrow.fs as fs
        import pyarrow.parquet as pq

        store, _ = fs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path}")
        rows = pq.ParquetFile(partition.path, filesystem=store).read_row_group(partition.group, columns=["c_name", "c_nationkey"])
        names, nations = rows.column(0).combine_chunks(), rows.column(1).to_pylist()
        n = len(nations)
        yield pa.RecordBatch.from_arrays([pa.array(["is located in"] * n), names, pa.array([f"nation {x}" for x in nations])], names=["rel", "arg1", "arg2"])


class AssertionSource(DataSource):
    """``spark.read.format("assertions").option("path", …)``."""

    @classmethod
    def name(cls) -> str:
        return "assertions"

    def schema(self) -> str:
        return "rel string, arg1 string, arg2 string"

    def reader(self, schema) -> AssertionReader:
        return AssertionReader(self.options)
