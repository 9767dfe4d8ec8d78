"""Many queries on the whole network, and one query with many starts."""

import pytest
from pyspark.sql import functions as F

from tests import brute
from tests.test_reach import HAND, answer, net_of, walk
from tilereach.operators import expand, trips
from tilereach.queries import core, measures
from tilereach.sources import networks


def plan_of(frame):
    return frame._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("case", HAND)
def test_hand_sized_with_wide_costs(spark, case):
    """Budgets beyond 32 bits, and a vertex that has no edges."""
    edges, schedule, budget, expected = HAND[case]
    net = net_of(spark, edges, schedule, places={99: (0, 0)})
    many = expand.query(spark, 1, budget / 60_000, 100_000, 1000).unionByName(expand.query(spark, 99, 2**40 / 60_000, 100_000, 1000, qid=1))
    found = {(r.qid, r.vid): r.cost_ms for r in expand.expand_many(net, many).vertices.collect()}
    assert found == {(0, v): c for v, c in expected.items()} | {(1, 99): 0}


def test_a_gate_with_several_openings(spark):
    net = net_of(spark, [(1, 2, 1, "gate", "csdt", 10_000, None, [(0, 20_000), (30_000, 80_000), (95_000, 99_000)])])
    assert answer(expand.expand_whole(net, expand.query(spark, 1, 5, 100_000, 1000))) == {1: 0, 2: 30_000}


@pytest.mark.parametrize("most", [expand.MOST_EDGES, 0])
def test_requests_of_events_equal_brute_force(spark, sf_dir, monkeypatch, most):
    """On the whole network and, as if that was too large, by tiles; the day before counts."""
    monkeypatch.setattr(expand, "MOST_EDGES", most)
    net = networks.grid(spark, sf_dir).with_day_before()
    edges = [r.asDict(recursive=True) for r in trips.packed_edges(net).collect()]
    asked = core.event_queries(spark, sf_dir).orderBy("arrive_ms").limit(4)
    expected = {(r.qid, v): c for r in asked.collect() for v, c in brute.solve(edges, r.vid, r.arrive_ms, r.budget_ms, r.speed_mm_s).items()}
    assert {(r.qid, r.vid): r.cost_ms for r in expand.expand_many(net, asked, 14).vertices.collect()} == expected


def test_answers_of_many_requests_are_not_written(spark, sf_dir, monkeypatch):
    """iso_batch_events wrote the labels of all requests in every round."""
    written = []
    monkeypatch.setattr(expand, "cut", lambda frame, keep=expand.cut: written.append(frame.columns) or keep(frame))
    found = core.iso_batch_events(spark, sf_dir)
    assert found.count() > 0 and not any("cost_ms" in columns for columns in written)


def test_the_network_is_not_repeated_for_requests(spark, sf_dir):
    """reach_per_user had a copy of all edges for every sixteen requests."""
    plan = plan_of(measures.reach_per_user(spark, sf_dir))
    assert "MapInArrow" in plan and "FlatMapCoGroupsInArrow" not in plan


def test_starts_of_one_query_give_the_nearest(spark):
    net = net_of(spark, [walk(1, 2, 1, 1000), walk(2, 3, 2, 1000), walk(3, 3, 4, 500)])
    asked = expand.query(spark, 1, 1, 100_000, 1000)
    asked = asked.unionByName(asked.withColumn("vid", F.lit(4).cast("long")))
    for strategy in (expand.expand_whole, expand.expand_tiles):
        assert answer(strategy(net, asked)) == {1: 0, 2: 1000, 3: 500, 4: 0}


def test_a_junction_is_labelled_once_for_all_stops(spark, sf_dir, monkeypatch):
    """stop_service_level labelled it for every stop, on a copy of the network for every 64 stops."""
    asked = []
    for name in ("expand_tiles", "expand_whole"):
        monkeypatch.setattr(expand, name, lambda net, queries, *rest, run=getattr(expand, name): asked.append(queries.select("qid").distinct().count()) or run(net, queries, *rest))
    row = measures.stop_service_level(spark, sf_dir).first()
    assert asked == [1] and 0 < row.served <= row.junctions


def test_few_labels_are_sent_to_the_edges(spark, sf_dir):
    """iso_by_sizes sorted all edges in every round of hops and of release."""
    edges = trips.packed_edges(networks.radial(spark, sf_dir)).select("u", "v").localCheckpoint()
    labels = spark.createDataFrame([(0, 1, 0, True), (0, 2, 5, False)], "qid bigint, vid bigint, cost_ms bigint, fresh boolean")
    finished, _ = expand.split_finished(labels, edges)
    assert "SortMergeJoin [u#" not in plan_of(finished) and "BroadcastHashJoin [u#" in plan_of(finished)


def test_answers_of_given_sizes_settle_no_hour_besides(spark, sf_dir, monkeypatch):
    """iso_by_sizes expanded an hour and ordered it, and used none of that."""
    monkeypatch.delattr(measures, "settled")
    monkeypatch.setattr(measures.runtime, "STRATEGIES", {k: measures.runtime.STRATEGIES[k] for k in ("whole", "vertex")})
    rows = measures._sizes("radial")(spark, sf_dir).collect()
    assert {r.strategy for r in rows} == {"whole", "vertex"} and len({(r.n, r.last_ms) for r in rows}) * 2 == len(rows)
