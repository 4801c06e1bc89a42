"""A data source that makes hot-spot grids: ``spark.read.format("hotspot").option("n", 256).load()``."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class HotspotSource(DataSource):
    """Rows ``(i, j, w)`` of an n x n grid with integer bumps; ``parts`` stripes are made in parallel."""

    @classmethod
    def name(cls) -> str:
        return "hotspot"

    def schema(self) -> str:
        return "i int, j int, w long"

    def reader(self, schema) -> DataSourceReader:
        return HotspotReader(self.options)


class HotspotReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.parts = int(options.get("n", 64)), int(options.get("parts", 4))
        self.spots = [tuple(int(v) for v in s.split(":")) for s in options.get("spots", "2:2,5:3,3:6").split(",")]

    def partitions(self) -> list[InputPartition]:
        return [InputPartition((self.n * p // self.parts, self.n * (p + 1) // self.parts)) for p in range(self.parts)]

    def read(self, partition: InputPartition):
        low, high = partition.value
        n = self.n
        for i in range(low, high):
            for j in range(n):
                w = 1
                for a, b in self.spots:
                    r2 = (i - a * n // 8) ** 2 + (j - b * n // 8) ** 2
                    w += max(0, 200 - 125000 * r2 // (9 * n * n))
                yield i, j, w
