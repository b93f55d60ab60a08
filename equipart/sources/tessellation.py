"""A data source of synthetic block maps: spark.read.format("tessellation").option("grid", 44).load()."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import SIDE


class TessellationSource(DataSource):
    """Options: grid (side), kind ("grid" or "brick"), tiles (partitions)."""

    @classmethod
    def name(cls) -> str:
        return "tessellation"

    def schema(self) -> str:
        return "block_id bigint, i bigint, j bigint, x bigint, y bigint, ring array<struct<x:bigint,y:bigint>>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(int(self.options.get("grid", 12)), self.options.get("kind", "grid"), int(self.options.get("tiles", 4)))


class _Reader(DataSourceReader):
    def __init__(self, grid: int, kind: str, tiles: int):
        self.grid, self.kind, self.tiles = grid, kind, max(1, min(tiles, grid))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(n) for n in range(self.tiles)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        g, step = self.grid, SIDE // self.grid
        for j in range(partition.value * g // self.tiles, (partition.value + 1) * g // self.tiles):
            shift = step // 2 if self.kind == "brick" and j % 2 else 0
            for i in range(g):
                left, right = i * step + (shift if i else 0), (i + 1) * step + (shift if i < g - 1 else 0)
                ring = [(left, j * step), (right, j * step), (right, (j + 1) * step), (left, (j + 1) * step)]
                yield j * g + i, i, j, (left + right) // 2, j * step + step // 2, ring
