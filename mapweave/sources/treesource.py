"""Data source ``seriestree``: the node table of a saved tree, one partition per file, with an optional view."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "node_id bigint, level int, parent_id bigint, n_entries bigint, n_series bigint, xlo double, ylo double, xhi double, yhi double"
COLUMNS = [c.split()[0] for c in SCHEMA.split(", ")]


class _File(InputPartition):
    def __init__(self, path: str, level: int):
        self.path, self.level = path, level


class TreeReader(DataSourceReader):
    """Reads through pyarrow's file systems; the view's rectangle prunes row groups by their statistics."""

    def __init__(self, path: str, view):
        self.path, self.view = path, view

    def partitions(self):
        from pyarrow import fs

        store, base = fs.FileSystem.from_uri(self.path)
        found = store.get_file_info(fs.FileSelector(f"{base}/nodes", recursive=True))
        return [_File(f.path, int(f.path.split("level=")[1].split("/")[0])) for f in sorted(found, key=lambda f: f.path) if f.path.endswith(".parquet")]

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.dataset as ds
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(self.path)
        wanted = None
        if self.view:
            a, b, c, d = self.view
            wanted = (ds.field("xlo") <= c) & (ds.field("xhi") >= a) & (ds.field("ylo") <= d) & (ds.field("yhi") >= b)
        rows = ds.dataset(partition.path, filesystem=store, format="parquet", partitioning=None).to_table(columns=[c for c in COLUMNS if c != "level"], filter=wanted)
        rows = rows.add_column(1, "level", pa.array([partition.level] * len(rows), pa.int32()))
        yield from rows.select(COLUMNS).to_batches()


class TreeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "seriestree"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema):
        view = self.options.get("view")
        return TreeReader(self.options["path"], tuple(map(float, view.split(","))) if view else None)


def register(spark: SparkSession) -> None:
    from mapweave.store import ship_package

    ship_package(spark)
    spark.dataSource.register(TreeSource)
