"""Every query of the engine with SQL against DuckDB on the smallest tables."""

import math

import duckdb
import pytest

import tilereach.queries.catalogue
import tilereach.queries.core
import tilereach.queries.measures  # noqa: F401
from tilereach import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: One of each kind; the driver compares all of them.
SAMPLE = ["net_stats_radial", "tile_addresses", "adaptive_leaves", "edges_touching_tile", "snap_points", "transfer_four_classes", "iso_gated", "iso_batch_events", "stretches", "zoom_sweep_peak", "zoom_best_median", "reach_rollup_region", "hop_chain", "quadkeys", "win_session", "stream_requests", "tile_reads", "stretches_released", "edge_trace", "predicted_cost_radial", "growth_time", "asof_departures", "stream_late_rows", "stream_cache"]


@pytest.fixture(scope="session")
def tables(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    return (None if math.isnan(v) else float(f"{v:.9g}")) if isinstance(v, float) else v if isinstance(v, (int, str, bool, type(None))) else str(v)


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_sql(spark, sf_dir, tables, name):
    frame = registry.queries()[name](spark, sf_dir)
    columns = sorted(frame.columns)
    expected = tables.sql(registry.oracle_sql()[name])
    assert sorted(expected.columns) == columns
    key = lambda r: tuple((x is None, str(x)) for x in r)
    got = sorted((tuple(map(plain, r)) for r in frame.select(*columns).collect()), key=key)
    want = sorted((tuple(map(plain, r)) for r in tables.sql(f"SELECT {', '.join(columns)} FROM ({registry.oracle_sql()[name]})").fetchall()), key=key)
    assert got == want
