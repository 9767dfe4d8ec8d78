import math

from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tilereach.functions import address


def plain_xy(lon, lat, z):
    n = 2**z
    x = math.floor((lon + 180) / 360 * n)
    y = math.floor((1 - math.asinh(math.tan(math.radians(lat))) / math.pi) / 2 * n)
    return min(max(x, 0), n - 1), min(max(y, 0), n - 1)


def morton(x, y):
    return sum((x >> i & 1) << 2 * i | (y >> i & 1) << 2 * i + 1 for i in range(24))


@settings(max_examples=3, deadline=None)
@given(st.lists(st.tuples(st.integers(-179_999_999, 179_999_999), st.integers(-84_000_000, 84_000_000), st.integers(0, 20)), min_size=1, max_size=60))
def test_point_lies_in_its_tile_and_parent(spark, points):
    frame = spark.createDataFrame(points, "lon long, lat long, z int")
    x, y = address.tile_xy(F.col("lon"), F.col("lat"), F.col("z"))
    rows = frame.withColumns({"x": x, "y": y}).withColumns({"key": address.tile_key(F.col("x"), F.col("y")), "b": address.tile_bounds(F.col("x"), F.col("y"), F.col("z"))})
    px, py = address.tile_xy(F.col("lon"), F.col("lat"), F.col("z") - 1)
    for r in rows.withColumn("parent", F.when(F.col("z") > 0, address.tile_key(px, py))).collect():
        assert (r.x, r.y) == plain_xy(r.lon / 1e6, r.lat / 1e6, r.z)
        assert r.key == morton(r.x, r.y)
        assert r.b.west - 1e-9 <= r.lon / 1e6 <= r.b.east + 1e-9 and r.b.south - 1e-9 <= r.lat / 1e6 <= r.b.north + 1e-9
        assert r.parent is None or r.key >> 2 == r.parent


def test_children_and_count(spark):
    row = spark.range(1).select(address.child_keys(F.lit(5)).alias("c"), address.parent_key(F.lit(23), 1).alias("p")).first()
    assert row.c == [20, 21, 22, 23] and row.p == 5 and address.tile_count(12) == 16_777_216
