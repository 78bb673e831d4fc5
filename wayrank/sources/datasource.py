"""A data source for index lists with filters that reach the files.

``spark.read.format("ordered_ix").load(path)`` reads what ``write_index`` wrote. Filters
on the bucket choose folders; filters on cell and rank skip row groups by their
statistics and rows by value, so a page of a list reads little more than its rows.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThanOrEqual, InputPartition, LessThanOrEqual

OPS = {EqualTo: "==", GreaterThanOrEqual: ">=", LessThanOrEqual: "<="}


class FilePart(InputPartition):
    def __init__(self, path: str) -> None:
        super().__init__(path)
        self.path = path


class OrderedIndexReader(DataSourceReader):
    def __init__(self, path: str, columns: list[str]) -> None:
        self.path, self.columns, self.filters = path, columns, []

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:  # noqa: N802
        for f in filters:
            if type(f) in OPS and len(f.attribute) == 1 and f.attribute[0] in ("cell", "rank", "bucket", "traj_id"):
                self.filters.append((f.attribute[0], OPS[type(f)], f.value))
            else:
                yield f

    def _dataset(self):  # noqa: ANN202
        import pyarrow.dataset as ds
        from pyarrow import fs

        files, root = fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path)
        return ds.dataset(root, filesystem=files, format="parquet", partitioning="hive")

    def _condition(self):  # noqa: ANN202
        import pyarrow.compute as pc

        out = None
        for name, op, value in self.filters:
            f = pc.field(name)
            one = f == value if op == "==" else f >= value if op == ">=" else f <= value
            out = one if out is None else out & one
        return out

    def partitions(self) -> list[FilePart]:
        return [FilePart(f.path) for f in self._dataset().get_fragments(filter=self._condition())] or [FilePart("")]

    def read(self, partition: FilePart) -> Iterator:
        if not partition.path:
            return
        data = self._dataset()
        for fragment in data.get_fragments():
            if fragment.path == partition.path:
                yield from fragment.to_batches(schema=data.schema, columns=self.columns, filter=self._condition())


class OrderedIndexSource(DataSource):
    """Options: path. Columns: cell, rank, lb, traj_id, bucket."""

    @classmethod
    def name(cls) -> str:
        return "ordered_ix"

    def schema(self) -> str:
        return "cell long, rank int, lb double, traj_id long, bucket int"

    def reader(self, schema) -> OrderedIndexReader:  # noqa: ANN001
        return OrderedIndexReader(self.options["path"], schema.names)


def register(spark) -> None:  # noqa: ANN001
    spark.dataSource.register(OrderedIndexSource)
