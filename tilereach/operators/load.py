"""What one request for a tile brings: its vertices, edges that touch it, edges into it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import address
from ..lineage import cut
from ..sources.networks import Network


def vertices_in(net: Network, tiles: DataFrame) -> DataFrame:
    """Vertices of a tiled network in tiles (tile)."""
    return net.vertices.join(tiles.select("tile").distinct(), "tile", "left_semi")


def vertices_within(net: Network, west: Column | float, south: Column | float, east: Column | float, north: Column | float) -> DataFrame:
    """Vertices in a half-open envelope in degrees; plain comparisons, so they reach the scan."""
    unit = lambda c: F.lit(c) * address.MICRO
    return net.vertices.filter((F.col("lon_u") >= unit(west)) & (F.col("lon_u") < unit(east)) & (F.col("lat_u") > unit(south)) & (F.col("lat_u") <= unit(north)))


def edges_touching(net: Network, tiles: DataFrame) -> DataFrame:
    """Edges with either end in the tiles, once each."""
    wanted = tiles.select("tile").distinct()
    at_u = net.edges.join(wanted.withColumnRenamed("tile", "tile_u"), "tile_u", "left_semi").select(*net.edges.columns)
    at_v = net.edges.join(wanted.withColumnRenamed("tile", "tile_v"), "tile_v", "left_semi").select(*net.edges.columns)
    return at_u.unionByName(at_v).dropDuplicates(["eid"])


def edges_into(net: Network, tiles: DataFrame) -> DataFrame:
    """Edges whose head lies in the tiles; all that an expansion reads."""
    return net.edges.join(tiles.select(F.col("tile").alias("tile_v")).distinct(), "tile_v", "left_semi")


def occupied_tiles(net: Network, zooms: list[int]) -> DataFrame:
    """(z, tile, vertices) of the non-empty tiles."""
    every = net.vertices.select("lon_u", "lat_u", F.explode(F.array(*map(F.lit, zooms))).alias("z"))
    return every.select("z", address.point_key(F.col("lon_u"), F.col("lat_u"), F.col("z")).alias("tile")).groupBy("z", "tile").agg(F.count("*").alias("vertices"))


def snap(points: DataFrame, net: Network, zoom: int = 17) -> DataFrame:
    """(pid, vid, dist2) of the nearest vertex to points (pid, lon_u, lat_u), the smaller id on ties.

    A point asks the nine tiles around it; what lies nearer than those reach is
    nearest of all. Points with nothing that near ask wider tiles, up to the whole map.
    """
    left, found = points.select("pid", "lon_u", "lat_u"), None
    for level in [*range(zoom, 2, -3), 0]:
        # Columns and rows are joined as they are: nine Morton keys in one expression make a plan that fills the driver.
        x, y = address.tile_xy(F.col("lon_u"), F.col("lat_u"), level)
        own = net.vertices.select("vid", F.col("lon_u").alias("x"), F.col("lat_u").alias("y"), x.alias("tile_x"), y.alias("tile_y"))
        asked = left.select("*", x.alias("own_x"), y.alias("own_y")).withColumn("t", F.explode(address.neighbours(F.col("own_x"), F.col("own_y"))))
        asked = asked.select("pid", "lon_u", "lat_u", "t.tile_x", "t.tile_y").hint("merge")  # the size of its file says little of its rows, so it is not broadcast
        apart = (F.col("lon_u") - F.col("x")) * (F.col("lon_u") - F.col("x")) + (F.col("lat_u") - F.col("y")) * (F.col("lat_u") - F.col("y"))
        near = asked.join(own, ["tile_x", "tile_y"]).groupBy("pid").agg(F.min(F.struct(apart.alias("dist2"), "vid")).alias("n")).select("pid", "n.vid", "n.dist2")
        if level:
            # A tile is no narrower than this anywhere below 60 degrees of latitude.
            reach = int(360 * address.MICRO / 2**level / 2)
            near = near.filter(F.col("dist2") <= reach * reach)
        near = cut(near)  # else each level has the plans of all before it twice
        found = near if found is None else found.unionByName(near)
        left = cut(left.join(near.select("pid"), "pid", "left_anti"))
        if level and left.isEmpty():
            break
    return found
