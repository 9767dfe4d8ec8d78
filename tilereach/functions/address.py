"""Tile column and row of a point, envelopes, Morton keys and their parents and children."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

MICRO = 1_000_000
#: The latitude at which the square web map ends.
MOST_LATITUDE = 85.0511


def tile_xy(lon_u: Column, lat_u: Column, zoom: Column | int) -> tuple[Column, Column]:
    """Column and row, counted from the north-west; cells are half-open, the outermost take what lies beyond."""
    side = F.pow(F.lit(2.0), F.lit(zoom) if isinstance(zoom, int) else zoom)
    lat = F.radians(F.least(F.greatest(lat_u / F.lit(float(MICRO)), F.lit(-MOST_LATITUDE)), F.lit(MOST_LATITUDE)))
    x = F.floor((lon_u / F.lit(float(MICRO)) + 180) / 360 * side)
    y = F.floor((1 - F.asinh(F.tan(lat)) / math.pi) / 2 * side)
    inside = lambda c: F.least(F.greatest(c, F.lit(0)), (side - 1).cast("long")).cast("long")
    return inside(x), inside(y)


def tile_bounds(x: Column, y: Column, zoom: Column | int) -> Column:
    """struct(west, south, east, north) in degrees."""
    side = F.pow(F.lit(2.0), F.lit(zoom) if isinstance(zoom, int) else zoom)
    lon = lambda c: c / side * 360 - 180
    lat = lambda c: F.degrees(F.atan(F.sinh(math.pi * (1 - 2 * c / side))))
    return F.struct(lon(x).alias("west"), lat(y + 1).alias("south"), lon(x + 1).alias("east"), lat(y).alias("north"))


#: Shifts and masks that move the low 32 bits of a number to its even places.
SPREAD = ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555))


def _spread(c: Column) -> Column:
    """The bits of a number at the even places."""
    found = c.cast("long")
    for shift, mask in SPREAD:
        found = found.bitwiseOR(F.shiftleft(found, shift)).bitwiseAND(F.lit(mask))
    return found


def tile_key(x: Column, y: Column) -> Column:
    """Morton key; a prefix of two bits less is the parent's."""
    return _spread(x).bitwiseOR(F.shiftleft(_spread(y), 1))


def point_key(lon_u: Column, lat_u: Column, zoom: Column | int) -> Column:
    return tile_key(*tile_xy(lon_u, lat_u, zoom))


def parent_key(key: Column, levels: int = 1) -> Column:
    return F.shiftright(key, 2 * levels)


def child_keys(key: Column) -> Column:
    return F.array(*(F.shiftleft(key, 2).bitwiseOR(F.lit(i)) for i in range(4)))


def tile_count(zoom: int) -> int:
    return 4**zoom


def neighbours(x: Column, y: Column, ring: int = 1) -> Column:
    """Columns and rows of the square of tiles around one; those beyond the map are no tiles."""
    steps = [(i, j) for i in range(-ring, ring + 1) for j in range(-ring, ring + 1)]
    return F.array(*(F.struct((x + i).alias("tile_x"), (y + j).alias("tile_y")) for i, j in steps))
