"""Python data source: nodes of a complete tree, generated in partitions by position."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class TreeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.fanout, self.height = int(options.get("fanout", 8)), int(options.get("height", 5))
        self.rows = int(options.get("rowsperpartition", 100_000))

    def partitions(self):
        out = []
        for level in range(1, self.height + 1):
            size = self.fanout ** (level - 1)
            out += [InputPartition((level, s, min(size, s + self.rows))) for s in range(0, size, self.rows)]
        return out

    def read(self, partition):
        level, start, end = partition.value
        for pos in range(start, end):
            yield level * 1_000_000_000 + pos, level, pos, (level - 1) * 1_000_000_000 + pos // self.fanout if level > 1 else None


class NetworkSource(DataSource):
    """``spark.read.format("sensor_tree").option("fanout", 8).option("height", 5)``"""

    @classmethod
    def name(cls) -> str:
        return "sensor_tree"

    def schema(self) -> str:
        return "node_id long, level int, pos long, parent_id long"

    def reader(self, schema):
        return TreeReader(self.options)
