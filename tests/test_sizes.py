"""What must not grow with a table beyond the work itself: plans and broadcasts; and that measures read their tables."""

import shutil

import pytest

from tilereach import registry
from tilereach.plans import cost, runtime
from tilereach.queries import measures


def plan_of(frame):
    return frame._jdf.queryExecution().executedPlan().toString()


def test_tiles_of_all_zooms_are_not_broadcast(spark, sf_dir):
    net = runtime.build(spark, sf_dir, "grid")
    steps = measures.settled(net, 5)
    tiles = cost.tiles_of(net, measures.ZOOMS)
    loads = cost.load_steps(steps, tiles)
    for frame in (loads, cost.tile_enter_steps(loads, tiles, net), cost.edge_enter_steps(steps, net, measures.ZOOMS)):
        assert "SortMergeJoin" in plan_of(frame)
    assert "BroadcastHashJoin" not in plan_of(loads) and "BroadcastHashJoin" not in plan_of(net.tiled(15).edges)


def test_the_costs_of_all_zooms_are_joined_from_written_measures(spark, sf_dir):
    found = measures._costs(*measures._grid(spark, sf_dir))
    assert plan_of(found).count("Scan ExistingRDD") <= 4


@pytest.mark.parametrize("name", ["edge_peak", "growth_slope"])
def test_measures_read_the_tables_each_time(spark, sf_dir, tmp_path, name):
    """The same folder with other tables, as when the tables were renewed within one application."""
    folder = shutil.copytree(sf_dir, tmp_path / "tables")
    rows = lambda: sorted(map(tuple, registry.queries()[name](spark, str(folder)).collect()))
    before = rows()
    whole = spark.read.parquet(f"{sf_dir}/customer.parquet")
    (folder / "customer.parquet").unlink()
    whole.filter("c_custkey < 100").coalesce(1).write.parquet(f"{folder}/customer.parquet")
    spark.catalog.refreshByPath(str(folder))
    assert rows() != before
