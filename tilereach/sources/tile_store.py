"""A Python data source whose partitions are the tiles of a synthetic address space.

It serves tile envelopes, one row a tile; filters x = n and y = n prune partitions where
the session has pushdown to Python sources on.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition
from pyspark.sql.types import StructType

from ..shipping import ship

SCHEMA = "z int, x bigint, y bigint, west double, north double"


class TileColumn(InputPartition):
    def __init__(self, x: int):
        super().__init__(x)


class TileReader(DataSourceReader):
    def __init__(self, zoom: int):
        self.zoom, self.only = zoom, {}

    def partitions(self) -> list[InputPartition]:
        side = 1 << self.zoom
        return [TileColumn(x) for x in range(side) if self.only.get("x", x) == x]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        side, x = 1 << self.zoom, partition.value
        for y in [self.only["y"]] if "y" in self.only else range(side):
            if 0 <= y < side:
                yield self.zoom, x, y, x / side * 360 - 180, math.degrees(math.atan(math.sinh(math.pi * (1 - 2 * y / side))))


class PruningTileReader(TileReader):
    """Takes over x = n and y = n; Spark calls this only where pushdown to Python sources is on."""

    def pushFilters(self, filters):  # noqa: N802
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute in (("x",), ("y",)) and f.attribute[0] not in self.only:
                self.only[f.attribute[0]] = f.value
            else:
                yield f


class TileStore(DataSource):
    @classmethod
    def name(cls) -> str:
        return "tile_store"

    def schema(self) -> StructType | str:
        return SCHEMA

    def reader(self, schema: StructType) -> DataSourceReader:
        kind = PruningTileReader if self.options.get("prune") == "true" else TileReader
        return kind(int(self.options.get("zoom", 4)))


def read(spark: SparkSession, zoom: int) -> DataFrame:
    """The tiles of a zoom, pruned by filters where the session allows it."""
    ship(spark)
    spark.dataSource.register(TileStore)
    prune = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
    return spark.read.format("tile_store").option("zoom", zoom).option("prune", prune).load()
