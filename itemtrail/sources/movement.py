"""A Python data source of generated movements: spark.read.format('movement_synth')."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Slice(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class MovementReader(DataSourceReader):
    def __init__(self, options: dict):
        self.tags, self.group, self.slices = int(options.get("tags", 1000)), int(options.get("group", 50)), int(options.get("slices", 4))

    def partitions(self) -> list[Slice]:
        cut = [self.tags * k // self.slices for k in range(self.slices + 1)]
        return [Slice(a, b) for a, b in zip(cut, cut[1:], strict=False)]

    def read(self, partition: Slice) -> Iterator[tuple]:
        for tag in range(partition.lo, partition.hi):
            g = tag // self.group
            yield tag, "plant", g * 10, g * 10 + 5
            yield tag, f"hub{g % 3}", g * 10 + 6, g * 10 + 9
            yield tag, f"shop{tag % self.group % 4}", g * 10 + 10, g * 10 + 10 + tag % self.group % 4


class MovementSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "movement_synth"

    def schema(self) -> str:
        return "tag long, loc string, t_in long, t_out long"

    def reader(self, schema) -> MovementReader:
        return MovementReader(self.options)
