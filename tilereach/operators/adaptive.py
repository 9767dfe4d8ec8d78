"""Chunks of about equal content: leaves of the quad-tree that hold at most so many vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import address
from ..sources.networks import Network

LEAST_ZOOM, MOST_ZOOM = 10, 19


def split(net: Network, max_vertices: int, least: int = LEAST_ZOOM, most: int = MOST_ZOOM) -> DataFrame:
    """(z, key, n): the widest tiles with at most ``max_vertices``; tiles of the last zoom are leaves anyway.

    A tile is a leaf if it is small enough and its parent is not: counts only fall from
    a parent to its child, so no ancestor needs a look.
    """
    finest = net.vertices.select(address.point_key(F.col("lon_u"), F.col("lat_u"), most).alias("key")).groupBy("key").agg(F.count("*").alias("n"))
    level = lambda z: finest.groupBy(address.parent_key(F.col("key"), most - z).alias("key")).agg(F.sum("n").alias("n"))
    leaves = level(least).filter(F.col("n") <= max_vertices).select(F.lit(least).alias("z"), "key", "n")
    for z in range(least + 1, most + 1):
        full = level(z - 1).filter(F.col("n") > max_vertices).select(F.col("key").alias("parent"))
        own = level(z) if z == most else level(z).filter(F.col("n") <= max_vertices)
        leaves = leaves.unionByName(own.withColumn("parent", address.parent_key(F.col("key"))).join(full, "parent", "left_semi").select(F.lit(z).alias("z"), "key", "n"))
    return leaves
