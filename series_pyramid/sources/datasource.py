"""Python data source of stored pyramids: ``spark.read.format("series_pyramid").load(path)``."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, InputPartition, LessThanOrEqual

SCHEMA = "series_id string, id bigint, x bigint, y bigint"


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class Reader(DataSourceReader):
    """Rows of one kind; id and series filters go down to the Parquet row groups."""

    def __init__(self, options):
        self.path, self.kind, self.filters = options["path"], options.get("kind", "detail"), []

    def pushFilters(self, filters):
        names = {EqualTo: "==", GreaterThanOrEqual: ">=", LessThanOrEqual: "<="}
        for f in filters:
            if type(f) in names and f.attribute in (("series_id",), ("id",)):
                self.filters.append((f.attribute[0], names[type(f)], f.value))
            else:
                yield f

    def partitions(self):
        from pyarrow import fs

        where, root = fs.FileSystem.from_uri(self.path) if "://" in self.path or self.path.startswith("file:") else (fs.LocalFileSystem(), self.path)
        found = where.get_file_info(fs.FileSelector(f"{root}/nodes/kind={self.kind}", recursive=True))
        return [_File(x.path) for x in found if x.path.endswith(".parquet")]

    def read(self, partition):
        import pyarrow.parquet as pq

        yield from pq.read_table(partition.path, columns=["series_id", "id", "x", "y"], filters=self.filters or None, partitioning=None).to_batches()


class PyramidSource(DataSource):
    @classmethod
    def name(cls):
        return "series_pyramid"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return Reader(self.options)


def register(spark) -> None:
    """Make the format known; filters reach a Python source only with this setting."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(PyramidSource)
