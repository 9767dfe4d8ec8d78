"""Expansion on the stored layout, as-of joins, discs, runtimes and streams against loops."""

import random

import pytest
from pyspark.sql import functions as F

import tilereach.queries.catalogue
import tilereach.queries.measures  # noqa: F401
from tests import brute
from tilereach import registry
from tilereach.operators import asof, circle, expand, stretch, trips
from tilereach.plans import runtime
from tilereach.sources import layout, networks


@pytest.fixture(scope="module")
def gated(spark, sf_dir):
    net = runtime.loaded(networks.gated(spark, sf_dir))
    return net, [r.asDict(recursive=True) for r in trips.packed_edges(net).collect()]


@pytest.mark.parametrize("how", [{}, {"release": True}, {"max_resident": 30}, {"release": True, "max_resident": 30}, {"zoom": 19}], ids=str)
def test_stored_runs_equal_brute_force(spark, sf_dir, gated, how):
    net, edges = gated
    store = layout.stored(spark, sf_dir, "gated")
    expected = brute.solve(edges, net.centre, expand.NINE, 300_000, expand.SPEED)
    queries = expand.query(spark, net.centre, 5)
    found = expand.expand_stored(store, queries, **{"zoom": 17} | how)
    assert {r.vid: r.cost_ms for r in found.vertices.collect()} == expected
    parts = lambda f: sorted(map(tuple, f.select("qid", "eid", "u", "v", "from_mm", "to_mm").collect()))
    assert parts(found.stretches) == parts(stretch.stretches(found.vertices, net, queries))


def test_a_tile_of_many_queries_is_dealt_over_tasks(spark, gated, monkeypatch):
    net, edges = gated
    monkeypatch.setattr(expand, "QUERIES_PER_TASK", 2)
    vids = [r.vid for r in net.vertices.orderBy("vid").limit(9).collect()]
    queries = spark.createDataFrame([(i, v, expand.NINE, 120_000, expand.SPEED) for i, v in enumerate(vids)], "qid long, vid long, arrive_ms long, budget_ms long, speed_mm_s long")
    expected = {(i, u): c for i, v in enumerate(vids) for u, c in brute.solve(edges, v, expand.NINE, 120_000, expand.SPEED).items()}
    assert {(r.qid, r.vid): r.cost_ms for r in expand.expand_tiles(net, queries, 12).vertices.collect()} == expected


def test_a_cap_bounds_the_vertices_of_a_round(spark, sf_dir):
    store = layout.stored(spark, sf_dir)
    found = expand.expand_stored(store, expand.query(spark, store.centre, 15), 17, max_resident=40)
    zoom = next(z for z in range(17, 20) if (layout.tiled(store.vertices(spark), store, z).groupBy("tile").count().agg(F.max("count")).first()[0]) <= 40)
    sizes = {r.tile: r["count"] for r in layout.tiled(store.vertices(spark), store, zoom).groupBy("tile").count().collect()}
    assert all(sum(sizes[t] for t in r["active"]) <= 40 for r in found.rounds) and len(found.rounds) > 1
    with pytest.raises(ValueError):
        expand.expand_stored(store, expand.query(spark, store.centre, 15), 17, max_resident=0)


def test_more_tiles_than_literals_are_joined(spark, sf_dir, monkeypatch):
    store = layout.stored(spark, sf_dir)
    few = expand.expand_stored(store, expand.query(spark, store.centre, 10), 18).vertices.collect()
    monkeypatch.setattr(layout, "MOST_LITERALS", 2)
    assert sorted(expand.expand_stored(store, expand.query(spark, store.centre, 10), 18, release=True).vertices.collect()) == sorted(few)


def test_reads_are_pruned(spark, sf_dir):
    store = layout.stored(spark, sf_dir)
    tile = layout.tiled(store.vertices(spark), store, 17).filter(F.col("vid") == store.centre).select("tile")
    plan = layout.edges_into(spark, store, tile, 17, layout.few_tiles(tile))._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    filters = plan.split("PushedFilters")[1].split("\n")[0]
    assert "PartitionFilters" in plan and "tile_prefix" in plan.split("PartitionFilters")[1].split("\n")[0] and "morton" in filters


def test_ranges_cover_all_tiles():
    rng = random.Random(3)
    for _ in range(50):
        tiles = rng.sample(range(500), rng.randint(1, 120))
        found = layout.ranges(tiles, 8)
        assert len(found) <= 8 and all(any(a <= t <= b for a, b in found) for t in tiles) and found == sorted(found)
    assert layout.ranges([5, 6, 7, 9]) == [(5, 7), (9, 9)]


def test_as_of_join_equals_loops(spark):
    rng = random.Random(1)
    rows = [(rng.randint(0, 3), rng.randint(0, 20), rng.randint(0, 99)) for _ in range(60)] + [(None, 1, 1), (1, None, 1)]
    probes = [(i, rng.randint(0, 4), rng.randint(-2, 22)) for i in range(80)] + [(80, None, 3), (81, 1, None)]
    found = asof.latest_before(spark.createDataFrame(probes, "i int, k int, x long"), spark.createDataFrame(rows, "k int, t long, d long"), ["k"], "x", "t", "d").collect()
    assert {r.i: r.d for r in found} == {i: max((d for k2, t, d in rows if k2 == k and t is not None and x is not None and t <= x), default=None) if k is not None else None for i, k, x in probes}


def test_discs_equal_loops(spark, sf_dir):
    net = networks.grid(spark, sf_dir)
    found = expand.expand_whole(net, expand.query(spark, net.centre, 5)).vertices
    place = {r.vid: (r.lon_u, r.lat_u) for r in net.vertices.collect()}
    for radius in (1500, 6000):
        loaded, chunks = set(), 0
        for _, vid in sorted((r.cost_ms, r.vid) for r in found.collect()):
            if vid not in loaded:
                chunks += 1
                x, y = place[vid]
                loaded |= {v for v, (a, b) in place.items() if (a - x) ** 2 + (b - y) ** 2 <= radius**2}
        row = circle.greedy_discs(found, net, radius).first()
        assert (row.chunks, row.loaded, row.settled) == (chunks, len(loaded), found.count())


def test_medians_by_a_clock_of_ours(spark):
    ticks = iter([0, 9, 10, 11, 20, 23, 30, 32])
    assert runtime.median_runtime(lambda: spark.range(1), 3, lambda: next(ticks)) == 2
    times = spark.createDataFrame([("tile", 5, 1.0), ("tile+release", 5, 1.01), ("whole", 5, 2.0), ("tile", 15, 3.0), ("whole", 15, 2.5)], "strategy string, mins int, seconds double")
    assert runtime.crossover(times) == 15
    assert [(r.family, r.mins, round(r.share, 6)) for r in runtime.release_effect(times).collect()] == [("tile", 5, 0.01)]
    sizes = spark.createDataFrame([("tile", 100, 1.0), ("tile", 200, 1.5), ("tile", 300, 2.0)], "strategy string, n bigint, seconds double")
    row = runtime.slopes(sizes).first()
    assert (round(row.ms_per_vertex, 6), round(row.r2, 6)) == (5, 1)


def test_experiments_run_on_a_small_network(spark, sf_dir):
    net = runtime.loaded(networks.grid(spark, sf_dir))
    times = runtime.by_budget(spark, net, [2], 1, ("whole", "tile")).collect()
    assert {r.strategy for r in times} == {"whole", "tile"} and all(r.seconds > 0 for r in times)
    assert [r.n for r in runtime.by_size(spark, net, [5, 10], 1, ("whole",)).collect()] == [5, 10]


def test_observed_rounds(spark, sf_dir):
    rows = {r.strategy: r for r in registry.queries()["expand_metrics"](spark, sf_dir).collect()}
    assert rows["tile 14"].rounds <= rows["tile 17"].rounds <= rows["vertex"].rounds
    assert all(rows[z].edges_read > 0 and rows[z].labels_made > 0 for z in ("tile 14", "tile 17"))


def test_sketched_requests_are_near_the_exact_ones(spark, sf_dir):
    row = registry.queries()["requests_exact_vs_hll"](spark, sf_dir).first()
    assert abs(row.estimate - row.exact) <= max(2, 0.06 * row.exact)


def test_sizes_of_stored_networks(spark, sf_dir):
    assert all(r.files > 0 and r.bytes > 0 for r in registry.queries()["net_stored_size"](spark, sf_dir).collect())
