"""The network on disk, clustered by tile, and pruned reads of single tiles from it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import address
from ..lineage import shared_folder
from ..operators.trips import packed_edges
from .networks import NETWORKS, Network

PREFIX_ZOOM, SORT_ZOOM = 12, 19
#: Tiles of one read that become literals of its filter; more are joined, and prune at run time.
MOST_LITERALS = 2000
#: Ranges of Morton keys that reach the scan as comparisons at most; they are widened to that number.
MOST_RANGES = 32


@dataclass(frozen=True)
class Store:
    """A written network: ``edges`` by the tile of their head, with packed trips, and ``vertices`` with the number of edges out of them."""

    path: str
    centre: int
    prefix_zoom: int = PREFIX_ZOOM
    sort_zoom: int = SORT_ZOOM

    def vertices(self, spark: SparkSession) -> DataFrame:
        return spark.read.parquet(f"{self.path}/vertices")

    def edges(self, spark: SparkSession) -> DataFrame:
        return spark.read.parquet(f"{self.path}/edges")


def write(net: Network, path: str, prefix_zoom: int = PREFIX_ZOOM, sort_zoom: int = SORT_ZOOM, files: int | None = None) -> Store:
    """Edges by the prefix of their head's tile, ranged and sorted by its Morton key, so that one tile is a run of a row group.

    Directories go by a coarse zoom and files by a fine one: millions of small files would come of one zoom for both.
    Timetables are packed once, here, and lie beside their edge.
    """
    place = net.vertices.withColumn("morton", address.point_key(F.col("lon_u"), F.col("lat_u"), sort_zoom)).withColumn("tile_prefix", address.parent_key(F.col("morton"), sort_zoom - prefix_zoom))
    degrees = net.edges.groupBy(F.col("u").alias("vid")).agg(F.count("*").alias("out_degree"))
    place = place.join(degrees, "vid", "left").withColumn("out_degree", F.coalesce("out_degree", F.lit(0)))
    at = place.select("vid", "morton", "tile_prefix")
    rows = packed_edges(net).join(at.withColumnRenamed("vid", "v"), "v").join(at.select(F.col("vid").alias("u"), F.col("morton").alias("morton_u")), "u")
    for name, frame, tie in (("edges", rows, "eid"), ("vertices", place, "vid")):
        ranged = frame.repartitionByRange(files, "tile_prefix", "morton") if files else frame.repartitionByRange("tile_prefix", "morton")
        ranged.sortWithinPartitions("tile_prefix", "morton", tie).write.mode("overwrite").partitionBy("tile_prefix").parquet(f"{path}/{name}")
    return Store(path, net.centre, prefix_zoom, sort_zoom)


_STORES: dict[tuple[str, str, str], Store] = {}


def stored(spark: SparkSession, sf_dir: str, name: str = "grid") -> Store:
    """A network of the given tables, written to the shared folder at its first use in an application."""
    key = spark.sparkContext.applicationId, sf_dir, name
    if key not in _STORES:
        _STORES[key] = write(NETWORKS[name](spark, sf_dir), shared_folder(spark, f"network-{name}"))
    return _STORES[key]


def ranges(tiles: list[int], most: int = MOST_RANGES) -> list[tuple[int, int]]:
    """Runs (first, last) that cover the tiles; over ``most`` of them, the nearest ones are joined."""
    runs: list[list[int]] = []
    for t in sorted(tiles):
        if runs and t <= runs[-1][1] + 1:
            runs[-1][1] = t
        else:
            runs.append([t, t])
    if len(runs) > most:
        gaps = sorted(range(1, len(runs)), key=lambda i: runs[i][0] - runs[i - 1][1], reverse=True)[: most - 1]
        cuts = [0, *sorted(gaps), len(runs)]
        runs = [[runs[a][0], runs[b - 1][1]] for a, b in zip(cuts, cuts[1:])]
    return [(a, b) for a, b in runs]


def tiled(rows: DataFrame, store: Store, zoom: int) -> DataFrame:
    """The rows of a stored table with their tile at a zoom."""
    return rows.withColumn("tile", address.parent_key(F.col("morton"), store.sort_zoom - zoom))


def few_tiles(tiles: DataFrame) -> list[int] | None:
    """The tiles of a table (tile) as numbers, unless there are more than MOST_LITERALS."""
    found = [r[0] for r in tiles.select("tile").distinct().limit(MOST_LITERALS + 1).collect()]
    return found if len(found) <= MOST_LITERALS else None


def in_tiles(rows: DataFrame, store: Store, tiles: DataFrame, zoom: int, few: list[int] | None = None) -> DataFrame:
    """The rows of a stored table in tiles (tile) of a zoom from the prefix one on, with their tile.

    ``few`` tiles become literals: their prefixes prune directories and their Morton ranges row
    groups. A table of tiles is joined; directories are then pruned at run time.
    """
    tiled_rows = tiled(rows, store, zoom)
    if few is None:
        wanted = tiles.select("tile").distinct().withColumn("tile_prefix", address.parent_key(F.col("tile"), zoom - store.prefix_zoom))
        return tiled_rows.join(wanted, ["tile_prefix", "tile"], "left_semi").select(*tiled_rows.columns)
    if not few:
        return tiled_rows.filter(F.lit(False))
    wide = 2 * (store.sort_zoom - zoom)
    near = F.lit(False)
    for first, last in ranges(few):
        near = near | F.col("morton").between(first << wide, ((last + 1) << wide) - 1)
    prefixes = sorted({t >> 2 * (zoom - store.prefix_zoom) for t in few})
    return tiled_rows.filter(F.col("tile_prefix").isin(prefixes) & near & F.col("tile").isin(few))


def edges_into(spark: SparkSession, store: Store, tiles: DataFrame, zoom: int, few: list[int] | None = None) -> DataFrame:
    """Edges into the tiles, with the tiles of both ends: what one request for each of them brings."""
    found = in_tiles(store.edges(spark), store, tiles, zoom, few)
    return found.withColumn("tile_u", address.parent_key(F.col("morton_u"), store.sort_zoom - zoom))


def vertices_in(spark: SparkSession, store: Store, tiles: DataFrame, zoom: int, few: list[int] | None = None) -> DataFrame:
    return in_tiles(store.vertices(spark), store, tiles, zoom, few)
