import pytest
from pyspark.sql import functions as F

from tests import brute
from tilereach.operators import expand, stretch, trips
from tilereach.plans import cost
from tilereach.sources import networks

EDGE = "eid long, u long, v long, system string, mode string, len_mm long, ride_ms long, open array<struct<a:bigint,b:bigint>>"


def net_of(spark, edges, schedule=(), places=None):
    """Vertices one tile of zoom 15 apart unless told otherwise."""
    ids = sorted({x for e in edges for x in e[1:3]} | set(places or ()))
    rows = [(i, "junction", *(places or {}).get(i, (13_370_000 + 12_000 * k, 52_510_000))) for k, i in enumerate(ids)]
    return networks.Network("hand", spark.createDataFrame(rows, "vid long, kind string, lon_u long, lat_u long"), spark.createDataFrame(edges, EDGE), spark.createDataFrame(list(schedule), "u long, v long, system string, service_day int, dep_s long, arr_s long"), 1)


def walk(eid, u, v, mm):
    return (eid, u, v, "walk", "csct", mm, None, None)


STRATEGIES = {
    "tile": expand.expand_tiles,
    "tile wide": lambda n, q: expand.expand_tiles(n, q, 10),
    "tile release": lambda n, q: expand.expand_tiles(n, q, 15, release=True),
    "vertex": expand.expand_vertices,
    "vertex release": lambda n, q: expand.expand_vertices(n, q, release=True),
    "whole": expand.expand_whole,
}


def answer(reach):
    rows = [(r.vid, r.cost_ms) for r in reach.vertices.collect()]
    assert len(rows) == len(dict(rows))
    return dict(rows)


# speed 1000 mm/s, so that a millimetre is a millisecond
HAND = {
    "cycle runs towards the query": ([walk(1, 2, 1, 1000), walk(2, 3, 2, 1000), walk(3, 1, 3, 1000), walk(4, 4, 3, 500)], [], 2500, {1: 0, 2: 1000, 3: 2000, 4: 2500}),
    "budget is inclusive": ([walk(1, 2, 1, 1000)], [], 1000, {1: 0, 2: 1000}),
    "too long an edge": ([walk(1, 2, 1, 1001)], [], 1000, {1: 0}),
    "latest departure that arrives in time": ([(1, 2, 1, "bus", "dsdt", None, None, None)], [(2, 1, "bus", 1, 90, 99), (2, 1, "bus", 1, 98, 101), (2, 1, "bus", 6, 99, 100)], 60_000, {1: 0, 2: 10_000}),
    "fast trip overtakes": ([(1, 2, 1, "bus", "dsdt", None, None, None)], [(2, 1, "bus", 1, 95, 98), (2, 1, "bus", 1, 80, 99)], 60_000, {1: 0, 2: 5_000}),
    "parallel edges": ([walk(1, 2, 1, 9000), (2, 2, 1, "bus", "dsdt", None, None, None), (3, 2, 1, "shuttle", "dsct", None, 4000, None)], [(2, 1, "bus", 1, 93, 99)], 60_000, {1: 0, 2: 4000}),
    "gate closes before": ([(1, 2, 1, "gate", "csdt", 10_000, None, [(0, 80_000)])], [], 60_000, {1: 0, 2: 30_000}),
    "gate opens later": ([(1, 2, 1, "gate", "csdt", 10_000, None, [(100_001, 200_000)])], [], 60_000, {1: 0}),
    "head without edges in": ([walk(1, 2, 1, 1000)], [], 10**9, {1: 0, 2: 1000}),
    "ties": ([walk(1, 2, 1, 1000), walk(2, 3, 1, 1000), walk(3, 4, 2, 1000), walk(4, 4, 3, 1000)], [], 5000, {1: 0, 2: 1000, 3: 1000, 4: 2000}),
    "no budget": ([walk(1, 2, 1, 1000)], [], 0, {1: 0}),
}


@pytest.mark.parametrize("case", HAND)
def test_hand_sized(spark, case):
    edges, schedule, budget, expected = HAND[case]
    net = net_of(spark, edges, schedule)
    queries = expand.query(spark, 1, budget / 60_000, 100_000, 1000)
    for name in ("tile", "vertex", "whole"):
        assert answer(STRATEGIES[name](net, queries)) == expected, name


def test_tile_guard_is_the_set_of_loaded_tiles(spark):
    """Vertex 3 lies in another tile and is reached only over the border edge; its own tile has to be asked for too."""
    net = net_of(spark, [walk(1, 2, 1, 100), walk(2, 3, 2, 100), walk(3, 4, 3, 100)], places={1: (13_370_000, 52_510_000), 2: (13_370_100, 52_510_000), 3: (13_390_000, 52_510_000), 4: (13_390_100, 52_510_000)})
    found = expand.expand_tiles(net, expand.query(spark, 1, 1, 100_000, 1000), 15)
    assert answer(found) == {1: 0, 2: 100, 3: 200, 4: 300} and len(found.rounds) == 2


def test_stretches_of_partial_edges_and_gates(spark):
    edges = [walk(1, 2, 1, 1000), walk(2, 3, 2, 5000), (3, 4, 1, "gate", "csdt", 10_000, None, [(95_000, 99_000)]), (4, 5, 1, "bus", "dsdt", None, None, None)]
    net = net_of(spark, edges, [(5, 1, "bus", 1, 99, 100)])
    queries = expand.query(spark, 1, 3 / 60, 100_000, 1000)
    parts = {r.eid: (r.from_mm, r.to_mm) for r in stretch.stretches(expand.expand_whole(net, queries).vertices, net, queries).collect()}
    # Edge 3: a wait of 1 s for the closed gate leaves 2 s of walking.
    assert parts == {1: (0, 1000), 2: (3000, 5000), 3: (8000, 10_000)}


@pytest.mark.parametrize("name", ["grid", "gated", "radial"])
def test_strategies_agree_with_brute_force(spark, sf_dir, name):
    net = networks.NETWORKS[name](spark, sf_dir)
    edges = [r.asDict(recursive=True) for r in trips.packed_edges(net).collect()]
    expected = brute.solve(edges, net.centre, expand.NINE, 300_000, expand.SPEED)
    assert 1 < len(expected)
    for strategy in STRATEGIES if name == "gated" else ("tile", "whole"):
        assert answer(STRATEGIES[strategy](net, expand.query(spark, net.centre, 5))) == expected, strategy


def test_every_event_is_a_request(spark, tmp_path):
    """On a cut-down copy of the smallest tables, whose events lie round midnight; the day before counts."""
    from tests.conftest import SMALL
    from tilereach import registry
    from tilereach.queries import core

    for name in ("customer", "supplier", "orders", "lineitem", "events"):
        rows = networks.read(spark, SMALL, name)
        if name == "events":
            rows = rows.filter("event_id IN (1, 2, 3, 500, 501, 997)").withColumn("ts", F.expr("date_trunc('DAY', ts) + make_interval(0, 0, 0, 0, 0, 3 * (event_id % 7), 0)").cast(rows.schema["ts"].dataType))
        rows.write.parquet(f"{tmp_path}/{name}.parquet")
    asked = registry.queries()["events_to_queries"](spark, str(tmp_path)).collect()
    assert len(asked) == 6 and any(r.arrive_ms < r.budget_ms for r in asked)
    edges = [r.asDict(recursive=True) for r in trips.packed_edges(networks.grid(spark, str(tmp_path))).collect()]
    for e in edges:
        e["trips"] = [{k: t[k] - d * 86_400_000 for k in t} for d in (1, 0) for t in e["trips"] or []]
    expected = {(r.qid, v): c for r in asked for v, c in brute.solve(edges, r.vid, r.arrive_ms, r.budget_ms, r.speed_mm_s).items()}
    assert {(r.qid, r.vid): r.cost_ms for r in core.iso_all_events(spark, str(tmp_path)).collect()} == expected


def test_trips_and_openings_of_the_day_before(spark):
    edges = [(1, 2, 1, "bus", "dsdt", None, None, None), (2, 3, 1, "gate", "csdt", 10_000, None, [(0, 86_400_000)])]
    net = net_of(spark, edges, [(2, 1, "bus", 1, 86_300, 86_390), (2, 1, "bus", 1, 86_395, 86_405)]).with_day_before()
    assert answer(expand.expand_tiles(net, expand.query(spark, 1, 5, 2_000, 1000))) == {1: 0, 2: 102_000, 3: 10_000}
    assert answer(expand.expand_tiles(net, expand.query(spark, 1, 5, 5_000, 1000))) == {1: 0, 2: 10_000, 3: 10_000}


def test_measures_equal_the_sequential_replay(spark, sf_dir):
    net = networks.grid(spark, sf_dir)
    edges = [r.asDict(recursive=True) for r in trips.packed_edges(net).collect()]
    best = brute.solve(edges, net.centre, expand.NINE, 300_000, expand.SPEED)
    vertices = spark.createDataFrame([(0, v, c) for v, c in best.items()], "qid long, vid long, cost_ms long")
    steps = cost.settle_steps(vertices)
    tile = {r.vid: r.tile for r in cost.tiles_of(net, [17]).collect()}
    traces = cost.vertex_traces(steps, net, [17]).collect()
    for strategy in ("tile", "vertex"):
        loads, trace = brute.replay(edges, list(tile), tile, best, strategy)
        changes = {r.step: (r.keep, r.release) for r in traces if r.strategy == strategy}
        now, got = (0, 0), []
        for step in range(1, len(trace) + 1):
            now = changes.get(step, now)
            got.append(now)
        assert got == trace
        asked = {r.strategy: r.requests for r in cost.requests(steps, net, [17], cost.limits(steps, [300_000]), "budget_ms").collect()}
        assert asked[strategy] == loads and asked["whole"] == 1


def test_more_budget_speed_or_systems_never_shrink_the_answer(spark, sf_dir):
    net = networks.grid(spark, sf_dir)
    size = lambda n, m, s=expand.SPEED: expand.expand_whole(n, expand.query(spark, n.centre, m, speed_mm_s=s)).vertices.count()
    assert size(net, 2) <= size(net, 4) <= size(net, 4, 2000)
    assert size(net.only_modes("csct"), 4) <= size(net, 4)


def test_packed_trips_are_a_rising_staircase(spark, sf_dir):
    rows = trips.pack(networks.grid(spark, sf_dir).schedule).collect()
    for r in rows:
        arr, dep = [t.arr for t in r.trips], [t.best_dep for t in r.trips]
        assert arr == sorted(set(arr)) and dep == sorted(set(dep)) and all(d < a for a, d in zip(arr, dep))


def test_empty_network(spark):
    net = net_of(spark, [], [], {1: (13_370_000, 52_510_000)})
    assert answer(expand.expand_tiles(net, expand.query(spark, 1, 5))) == {1: 0}
    assert answer(expand.expand_tiles(net, expand.query(spark, 7, 5))) == {}
    assert net.vertices.filter(F.col("vid") == 1).count() == 1
