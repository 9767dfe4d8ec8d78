"""Snapping points to vertices: answers at the edge of the map, and what the driver has to hold."""

from tests.test_many import plan_of
from tests.test_reach import net_of, walk
from tilereach.operators import load
from tilereach.queries import core


def test_nearest_of_all_whatever_the_distance(spark):
    """The smaller id on ties, points far from every vertex, points at the ends of the map."""
    places = {1: (0, 0), 2: (100, 0), 3: (100, 0), 4: (179_999_990, 85_051_000), 5: (-179_999_990, -85_051_000), 6: (2_900, 10)}
    net = net_of(spark, [walk(1, 2, 1, 1000)], places=places)
    points = {10: (50, 0), 11: (99, 1), 12: (2_000, 0), 13: (40_000_000, 3), 14: (179_999_999, 85_051_100), 15: (-180_000_000, -85_051_100), 16: (1_450, 5), 17: (20_000, 20_000)}
    found = {r.pid: (r.dist2, r.vid) for r in load.snap(spark.createDataFrame([(p, *at) for p, at in points.items()], "pid bigint, lon_u bigint, lat_u bigint"), net).collect()}
    at = {r.vid: (r.lon_u, r.lat_u) for r in net.vertices.collect()}
    assert found == {p: min(((x - a) ** 2 + (y - b) ** 2, v) for v, (a, b) in at.items()) for p, (x, y) in points.items()}


def test_the_plan_is_small_and_nothing_is_broadcast(spark, sf_dir, monkeypatch):
    """Nine Morton keys were one expression, and the points went to every executor by the size of their file."""
    plans = []
    monkeypatch.setattr(load, "cut", lambda frame, keep=load.cut: plans.append(plan_of(frame)) or keep(frame))
    assert core.snap_points(spark, sf_dir).count() > 0
    assert plans and all(len(plan) < 20_000 and "FLOOR" in plan for plan in plans[:1]) and "Broadcast" not in plans[0]
