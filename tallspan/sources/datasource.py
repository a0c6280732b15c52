"""A Python data source for coordinate text: spark.read.format('coordmatrix').load(folder of files)."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class CoordinateSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "coordmatrix"

    def schema(self) -> str:
        return "row_id long, col_id long, value double"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    """One partition a file; files must be on a path that all executors mount."""

    def __init__(self, options):
        self.path = options["path"]

    def partitions(self) -> list[InputPartition]:
        import os

        files = [os.path.join(self.path, f) for f in sorted(os.listdir(self.path))] if os.path.isdir(self.path) else [self.path]
        return [InputPartition(f) for f in files]

    def read(self, partition: InputPartition):
        with open(partition.value, encoding="utf-8") as f:
            body = (line.split() for line in f if line.strip() and not line.startswith("%"))
            next(body, None)  # sizes
            for p in body:
                yield int(p[0]) - 1, int(p[1]) - 1, float(p[2]) if len(p) > 2 else 1.0


def register(spark) -> None:
    spark.dataSource.register(CoordinateSource)
