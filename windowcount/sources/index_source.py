"""format('windowcount'): read a stored point set with windows pushed down to the reader, by Spark's Python data source API."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


class PointsSource(DataSource):
    """Options: path (a Parquet file or folder), x, y (column names)."""

    @classmethod
    def name(cls) -> str:
        return "windowcount"

    def schema(self) -> str:
        return "x double, y double"

    def reader(self, schema) -> PointsReader:
        return PointsReader(self.options)


class PointsReader(DataSourceReader):
    _OPS = {GreaterThan: ">", GreaterThanOrEqual: ">=", LessThan: "<", LessThanOrEqual: "<=", EqualTo: "=="}

    def __init__(self, options):
        self.options, self.kept = options, []

    def pushFilters(self, filters):
        """Comparisons of x and y go to Parquet's row-group statistics; Spark checks all of them again."""
        for f in filters:
            op = self._OPS.get(type(f))
            if op and f.attribute in (("x",), ("y",)):
                self.kept.append((self.options[f.attribute[0]], op, f.value))
            yield f

    def partitions(self):
        import pyarrow.dataset as ds

        return [InputPartition(f.path) for f in ds.dataset(self.options["path"]).get_fragments()]

    def read(self, partition):
        import pyarrow as pa
        import pyarrow.parquet as pq

        x, y = self.options["x"], self.options["y"]
        table = pq.read_table(partition.value, columns=[x, y], filters=self.kept or None)
        for batch in table.rename_columns(["x", "y"]).to_batches():
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.float64()), batch.column(1).cast(pa.float64())], names=["x", "y"])
