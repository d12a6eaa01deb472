"""A data source that makes grid roads of any size, one slice of rows per partition."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class GridSource(DataSource):
    """spark.read.format("road_grid").option("rows", r).option("columns", c).load()

    Options: rows, columns, labels (default 5), partitions (default 4). Vertex (y, x) has
    the id y * columns + x; weights and labels are arithmetic in it, so any slice is
    independent of the others.
    """

    @classmethod
    def name(cls) -> str:
        return "road_grid"

    def schema(self) -> str:
        return "eid bigint, u bigint, v bigint, w bigint, label int, mask bigint"

    def reader(self, schema) -> DataSourceReader:
        return GridReader(self.options)


class GridReader(DataSourceReader):
    def __init__(self, options):
        self.rows, self.columns = int(options.get("rows", 10)), int(options.get("columns", 10))
        self.labels, self.parts = int(options.get("labels", 5)), int(options.get("partitions", 4))

    def partitions(self):
        return [InputPartition((self.rows * i // self.parts, self.rows * (i + 1) // self.parts)) for i in range(self.parts)]

    def read(self, partition):
        low, high = partition.value
        for y in range(low, high):
            for x in range(self.columns):
                u = y * self.columns + x
                for side, v in ((0, u + 1 if x + 1 < self.columns else None), (1, u + self.columns if y + 1 < self.rows else None)):
                    if v is not None:
                        label = (u * 7 + side * 3) % self.labels
                        yield (2 * u + side, u, v, 100 + (u * 37 + side * 11) % 900, label, 1 << label)


def register(spark) -> None:
    spark.dataSource.register(GridSource)
