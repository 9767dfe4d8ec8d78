"""The relational, window, set, scalar and streaming operators around the methods."""

from __future__ import annotations

import uuid

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window, WindowSpec

from ..functions import address
from ..functions.transfer import walk_ms
from ..lineage import shared_folder
from ..operators import asof, expand, stretch, trips
from ..registry import register
from ..shipping import ship
from ..sources import layout, networks, tile_store
from ..sources.networks import read
from ..streaming import requests as streams
from . import sql

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _n() -> Column:
    return F.count("*").alias("n")


def _order() -> WindowSpec:
    return Window.partitionBy("region").orderBy("cost_ms", "vid")


def _by_arrival() -> WindowSpec:
    return Window.partitionBy("u", "v").orderBy("arr_s")


NET = f"WITH {sql.network()}"


def scan_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = [read(spark, sf_dir, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("table_name"), "n") for t in TABLES]
    found = counts[0]
    for one in counts[1:]:
        found = found.unionByName(one)
    return found


register("scan_counts", scan_counts, " UNION ALL ".join(f"SELECT '{t}' AS table_name, count(*) AS n FROM {t}" for t in TABLES))


def _folder(spark: SparkSession) -> str:
    return shared_folder(spark, "exchange")


def _roundtrip(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = networks.grid(spark, sf_dir).edges.select("eid", "u", "v", "system", "len_mm")
        path = _folder(spark)
        rows.write.format(kind).save(path)
        return spark.read.format(kind).schema(rows.schema).load(path)

    return run


for _kind in ("csv", "orc", "json"):
    register(f"roundtrip_{_kind}", _roundtrip(_kind), f"{NET} SELECT eid, u, v, system, len_mm FROM edge")


def roundtrip_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges as lines of text and back."""
    path = _folder(spark)
    networks.grid(spark, sf_dir).edges.select(F.concat_ws("\t", "eid", "u", "v", "system", "len_mm")).write.text(path)
    part = F.split("value", "\t")
    get = lambda i, kind: F.get(part, F.lit(i)).cast(kind)
    return spark.read.text(path).select(get(0, "long").alias("eid"), get(1, "long").alias("u"), get(2, "long").alias("v"), get(3, "string").alias("system"), get(4, "long").alias("len_mm"))


register("roundtrip_text", roundtrip_text, f"{NET} SELECT eid, u, v, system, len_mm FROM edge")


def bucketed_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """In-edges beside out-edges of each vertex, from two tables in equal buckets, which need no exchange."""
    edges, names = networks.grid(spark, sf_dir).edges, [f"{n}_{uuid.uuid4().hex[:8]}" for n in ("into", "out_of")]
    for name, end in zip(names, ("v", "u"), strict=True):
        edges.select(F.col(end).alias("vid"), "eid").write.bucketBy(8, "vid").sortBy("vid").option("path", _folder(spark)).saveAsTable(name)
    one, two = (spark.table(n).groupBy("vid").agg(F.count("*").alias(c)) for n, c in zip(names, ("n_in", "n_out"), strict=True))
    return one.join(two, "vid")


register("bucketed_join", bucketed_join, f"{NET} SELECT vid, n_in, n_out FROM (SELECT v AS vid, count(*) AS n_in FROM edge GROUP BY v) JOIN (SELECT u AS vid, count(*) AS n_out FROM edge GROUP BY u) USING (vid)")


def net_stored_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Files and bytes of each stored network."""
    found = None
    for name in networks.NETWORKS:
        files = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").load(layout.stored(spark, sf_dir, name).path).select("length")
        one = files.agg(F.count("*").alias("files"), F.sum("length").alias("bytes")).select(F.lit(name).alias("network"), "files", "bytes")
        found = one if found is None else found.unionByName(one)
    return found


# No SQL: sizes of files.
register("net_stored_size", net_stored_size)


def asof_departures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each transit edge into a reached vertex the latest departure that still arrives when that vertex wants."""
    net = networks.grid(spark, sf_dir)
    reached = expand.expand_whole(net, expand.query(spark, net.centre, 15)).vertices
    probes = net.edges.filter("mode = 'dsdt'").join(reached.withColumnRenamed("vid", "v"), "v").select("u", "v", "system", (F.lit(expand.NINE) - F.col("cost_ms")).alias("wanted_ms"))
    rows = net.schedule.filter("service_day <= 5").select("u", "v", "system", (F.col("arr_s") * 1000).alias("arr_ms"), "dep_s")
    return asof.latest_before(probes, rows, ["u", "v", "system"], "wanted_ms", "arr_ms", "dep_s")


register("asof_departures", asof_departures, sql.reach() + ", p AS (SELECT e.u, e.v, e.system, 32400000 - d AS wanted_ms FROM iso JOIN edge e ON e.v = iso.vid WHERE mode = 'dsdt') SELECT p.*, (SELECT max(dep_s) FROM schedule s WHERE s.u = p.u AND s.v = p.v AND s.system = p.system AND service_day <= 5 AND arr_s * 1000 <= wanted_ms) AS dep_s FROM p")


def layout_rowcounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges for each directory of the clustered layout."""
    path = _folder(spark)
    layout.write(networks.grid(spark, sf_dir), path)
    return spark.read.parquet(f"{path}/edges").groupBy(F.col("tile_prefix").cast("long").alias("tile_prefix")).agg(F.count("*").alias("n"))


register("layout_rowcounts", layout_rowcounts, f"{NET}, t AS ({sql.tile_of('12')}) SELECT tile AS tile_prefix, count(*) AS n FROM edge JOIN t ON t.vid = v GROUP BY ALL")


def tile_store_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tile_store.read(spark, 5).filter("x = 17").select("z", "x", "y", F.round("west", 9).alias("west"), F.round("north", 9).alias("north"))


register("tile_store_read", tile_store_read, "SELECT 5 AS z, 17::BIGINT AS x, y, round(17 / 32 * 360 - 180, 9) AS west, round(degrees(atan(sinh(pi() * (1 - 2 * y / 32)))), 9) AS north FROM (SELECT unnest(range(32)) AS y)")


def stretch_geojson(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stretches as lines between the points where they start and end, in micro-degrees."""
    net = networks.grid(spark, sf_dir)
    queries = expand.query(spark, net.centre, 5)
    parts = stretch.stretches(expand.expand_whole(net, queries).vertices, net, queries)
    end = lambda p: net.vertices.select(F.col("vid").alias(p), F.col("lon_u").alias(f"x_{p}"), F.col("lat_u").alias(f"y_{p}"))
    placed = parts.join(end("u"), "u").join(end("v"), "v")
    at = lambda a, b: F.col(a) + networks.div((F.col(b) - F.col(a)) * F.col("from_mm"), F.col("to_mm"))
    line = F.to_json(F.struct(F.lit("LineString").alias("type"), F.array(F.array(at("x_u", "x_v"), at("y_u", "y_v")), F.array("x_v", "y_v")).alias("coordinates")))
    return placed.select("eid", line.alias("geometry"))


_AT = "a.{c} + (b.{c} - a.{c}) * from_mm // len_mm"
register("stretch_geojson", stretch_geojson, sql.reach(minutes=5) + f""", p AS (SELECT eid, u, v, len_mm, CASE WHEN d + (len_mm * 1000 + 1332) // 1333 <= 300000 THEN 0 ELSE greatest(0, len_mm - ((300000 - d) * 1333) // 1000) END AS from_mm FROM iso JOIN edge ON v = iso.vid WHERE mode = 'csct')
SELECT eid, '{{"type":"LineString","coordinates":[[' || ({_AT.format(c='lon_u')}) || ',' || ({_AT.format(c='lat_u')}) || '],[' || b.lon_u || ',' || b.lat_u || ']]}}' AS geometry FROM p JOIN vertex a ON a.vid = u JOIN vertex b ON b.vid = v""")

register("edges_walkable", lambda s, d: networks.gated(s, d).edges.filter("mode LIKE 'cs%' AND len_mm BETWEEN 70000 AND 80000 AND NOT (ride_ms <=> 1)").select("eid", "len_mm"), f"WITH {sql.network('gated')} SELECT eid, len_mm FROM edge WHERE mode LIKE 'cs%' AND len_mm BETWEEN 70000 AND 80000 AND ride_ms IS DISTINCT FROM 1")
register("hops_working_day", lambda s, d: networks.grid(s, d).schedule.filter(F.col("service_day").isin(1, 2, 3, 4, 5)).groupBy("system").agg(F.count("*").alias("n"), F.min("dep_s").alias("first_s"), F.max("arr_s").alias("last_s")), f"{NET} SELECT system, count(*) AS n, min(dep_s) AS first_s, max(arr_s) AS last_s FROM schedule WHERE service_day <= 5 GROUP BY ALL")


def _one_hop(hint: str | None):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        net = networks.grid(spark, sf_dir)
        near = net.edges.filter(F.col("v") == net.centre).select(F.col("u").alias("v"))
        side = near.distinct() if hint is None else near.distinct().hint(hint)
        edges = net.edges.filter("mode = 'csct'")
        return edges.join(F.broadcast(side) if hint is None else side, "v").groupBy("u").agg(F.min(walk_ms(F.col("len_mm"), F.lit(expand.SPEED))).alias("cost_ms"))

    return run


_HOP = f"{NET} SELECT u, min((len_mm * 1000 + 1332) // 1333) AS cost_ms FROM edge WHERE mode = 'csct' AND v IN (SELECT u FROM edge WHERE v = (SELECT vid FROM centre)) GROUP BY u"
# The broadcast side is the neighbours of one vertex.
for _name, _hint in (("one_hop_relax", None), ("one_hop_relax_merge", "merge"), ("one_hop_relax_hash", "shuffle_hash")):
    register(_name, _one_hop(_hint), _HOP)


def tiles_never_loaded(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir).tiled(15)
    loaded = net.vertices.join(expand.expand_whole(net, expand.query(spark, net.centre, 15)).vertices, "vid").select("tile")
    return net.vertices.select("tile").distinct().join(loaded, "tile", "left_anti")


register("tiles_never_loaded", tiles_never_loaded, sql.reach() + f", t AS ({sql.tile_of('15')}) SELECT DISTINCT tile FROM t WHERE tile NOT IN (SELECT tile FROM t JOIN iso USING (vid))")
register("open_at_arrival", lambda s, d: (e := networks.gated(s, d).edges.filter("mode = 'csdt'")).select("eid", F.inline("open")).filter(F.lit(expand.NINE).between(F.col("a"), F.col("b"))).select("eid", F.col("a").alias("from_ms"), F.col("b").alias("to_ms")), f"WITH {sql.network('gated')} SELECT eid, from_ms, to_ms FROM edge WHERE mode = 'csdt' AND 32400000 BETWEEN from_ms AND to_ms")
register("zoom_budget_grid", lambda s, d: s.range(13, 20).select(F.col("id").cast("int").alias("z")).crossJoin(s.createDataFrame([(m,) for m in (5, 10, 15, 30, 45, 60)], "mins int")).filter("mins >= 5 * (z - 12)"), "SELECT z, mins FROM (SELECT unnest(range(13, 20))::INT AS z), (SELECT unnest([5, 10, 15, 30, 45, 60]) AS mins) WHERE mins >= 5 * (z - 12)")


def last_trip_lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The trip of latest departure of each transit edge that arrives by nine, by a correlated subquery."""
    net = networks.grid(spark, sf_dir)
    tag = uuid.uuid4().hex[:8]
    net.edges.filter("mode = 'dsdt'").createOrReplaceTempView(f"lines_{tag}")
    net.schedule.filter("service_day <= 5 AND arr_s <= 32400").createOrReplaceTempView(f"trips_{tag}")
    return spark.sql(f"SELECT l.u, l.v, l.system, t.dep_s, t.arr_s FROM lines_{tag} l, LATERAL (SELECT dep_s, arr_s FROM trips_{tag} s WHERE s.u = l.u AND s.v = l.v AND s.system = l.system ORDER BY dep_s DESC, arr_s LIMIT 1) t")


register("last_trip_lateral", last_trip_lateral, f"{NET} SELECT u, v, system, dep_s, arr_s FROM schedule WHERE service_day <= 5 AND arr_s <= 32400 QUALIFY row_number() OVER (PARTITION BY u, v, system ORDER BY dep_s DESC, arr_s) = 1")
register("min_cost_merge", lambda s, d: networks.gated(s, d).edges.filter("len_mm IS NOT NULL").groupBy("v").agg(F.min("len_mm").alias("least"), F.min_by("u", F.struct("len_mm", "u")).alias("from_vid")), f"WITH {sql.network('gated')} SELECT v, min(len_mm) AS least, arg_min(u, struct_pack(a := len_mm, b := u)) AS from_vid FROM edge WHERE len_mm IS NOT NULL GROUP BY v")
register("trips_per_edge", lambda s, d: networks.grid(s, d).schedule.groupBy("u", "v").agg(F.count("*").alias("n"), F.median("dep_s").alias("mid_s"), F.array_sort(F.collect_set("system")).alias("s")).select("u", "v", "n", "mid_s", F.array_join("s", "|").alias("systems")), f"{NET} SELECT u, v, count(*) AS n, median(dep_s) AS mid_s, array_to_string(list_sort(list(DISTINCT system)), '|') AS systems FROM schedule GROUP BY ALL")


def requests_exact_vs_hll(spark: SparkSession, sf_dir: str) -> DataFrame:
    tiles = networks.grid(spark, sf_dir).tiled(17).vertices
    return tiles.agg(F.countDistinct("tile").alias("exact"), F.approx_count_distinct("tile", 0.02).alias("estimate"))


register("requests_exact_vs_hll", requests_exact_vs_hll)


def _places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reached customers with nation, region and segment."""
    net = networks.grid(spark, sf_dir)
    found = expand.expand_whole(net, expand.query(spark, net.centre, 15)).vertices
    customers = read(spark, sf_dir, "customer").join(found, F.col("c_custkey") == F.col("vid"))
    nations = read(spark, sf_dir, "nation").join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return customers.join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select("vid", "cost_ms", F.col("r_name").alias("region"), F.col("n_name").alias("nation"), F.col("c_mktsegment").alias("segment"))


PLACES = sql.reach() + ", place AS (SELECT iso.vid, d AS cost_ms, r_name AS region, n_name AS nation, c_mktsegment AS segment FROM iso JOIN customer ON c_custkey = iso.vid JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey)"
register("reach_rollup_region", lambda s, d: _places(s, d).rollup("region", "nation").agg(_n(), F.max("cost_ms").alias("farthest_ms")), f"{PLACES} SELECT region, nation, count(*) AS n, max(cost_ms) AS farthest_ms FROM place GROUP BY ROLLUP (region, nation)")
register("reach_grouping_sets", lambda s, d: _places(s, d).groupingSets([["region"], ["segment"], []], "region", "segment").agg(_n(), F.grouping_id().alias("g")), f"{PLACES} SELECT region, segment, count(*) AS n, GROUPING_ID(region, segment) AS g FROM place GROUP BY GROUPING SETS ((region), (segment), ())")
register("edges_cube_mode_system", lambda s, d: networks.gated(s, d).edges.cube("mode", "system").agg(_n()), f"WITH {sql.network('gated')} SELECT mode, system, count(*) AS n FROM edge GROUP BY CUBE (mode, system)")
register("reach_pivot", lambda s, d: _places(s, d).groupBy("region").pivot("segment", ["AUTOMOBILE", "BUILDING"]).agg(F.count("vid")).select("region", *(F.coalesce(c, F.lit(0)).alias(c.lower()) for c in ("AUTOMOBILE", "BUILDING"))), f"{PLACES} SELECT region, count(*) FILTER (segment = 'AUTOMOBILE') AS automobile, count(*) FILTER (segment = 'BUILDING') AS building FROM place GROUP BY region")
register("reach_unpivot", lambda s, d: _places(s, d).groupBy("region").agg(F.min("cost_ms").alias("nearest"), F.max("cost_ms").alias("farthest")).unpivot("region", ["nearest", "farthest"], "which", "cost_ms"), f"{PLACES} SELECT region, 'nearest' AS which, min(cost_ms) AS cost_ms FROM place GROUP BY region UNION ALL SELECT region, 'farthest', max(cost_ms) FROM place GROUP BY region")

register("settle_order", lambda s, d: _places(s, d).select("vid", F.row_number().over(_order()).alias("nth"), F.rank().over(Window.partitionBy("region").orderBy("cost_ms")).alias("rank"), F.dense_rank().over(Window.partitionBy("region").orderBy("cost_ms")).alias("dense")), f"{PLACES} SELECT vid, row_number() OVER (PARTITION BY region ORDER BY cost_ms, vid) AS nth, rank() OVER w AS rank, dense_rank() OVER w AS dense FROM place WINDOW w AS (PARTITION BY region ORDER BY cost_ms)")
register("reach_bands", lambda s, d: _places(s, d).select("vid", F.ntile(4).over(_order()).alias("band"), F.round(F.percent_rank().over(_order()), 9).alias("share")), f"{PLACES} SELECT vid, ntile(4) OVER w AS band, round(percent_rank() OVER w, 9) AS share FROM place WINDOW w AS (PARTITION BY region ORDER BY cost_ms, vid)")
register("reach_neighbours_in_order", lambda s, d: _places(s, d).select("vid", F.lag("vid").over(_order()).alias("before"), F.lead("vid").over(_order()).alias("after"), F.first("vid").over(_order()).alias("nearest"), F.nth_value("vid", 2).over(_order().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"), F.last("vid").over(_order().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("farthest")), f"{PLACES} SELECT vid, lag(vid) OVER w AS before, lead(vid) OVER w AS after, first_value(vid) OVER w AS nearest, nth_value(vid, 2) OVER f AS second, last_value(vid) OVER f AS farthest FROM place WINDOW w AS (PARTITION BY region ORDER BY cost_ms, vid), f AS (PARTITION BY region ORDER BY cost_ms, vid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
register("hop_chain", lambda s, d: networks.runs(s, d), f"{NET} SELECT a AS from_stop, b AS to_stop, system, service_day, dep_s, arr_s FROM hop")
register("running_best_departure", lambda s, d: networks.grid(s, d).schedule.select("u", "v", "arr_s", "dep_s", F.max("dep_s").over(_by_arrival()).alias("best_s")), f"{NET} SELECT u, v, arr_s, dep_s, max(dep_s) OVER (PARTITION BY u, v ORDER BY arr_s) AS best_s FROM schedule")
register("trips_within_10min", lambda s, d: networks.grid(s, d).schedule.select("u", "v", "arr_s", F.count("*").over(_by_arrival().rangeBetween(-600, 0)).alias("n")), f"{NET} SELECT u, v, arr_s, count(*) OVER (PARTITION BY u, v ORDER BY arr_s RANGE BETWEEN 600 PRECEDING AND CURRENT ROW) AS n FROM schedule")
register("farthest_10", lambda s, d: _places(s, d).orderBy(F.desc("cost_ms"), "vid").limit(10).select("vid", "cost_ms"), f"{PLACES} SELECT vid, cost_ms FROM place ORDER BY cost_ms DESC, vid LIMIT 10")


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    net = networks.grid(spark, sf_dir)
    found = [expand.expand_whole(net, expand.query(spark, v, 5)).vertices.select("vid") for v in (net.centre, net.centre + 1)]
    return found[0], found[1]


TWO = sql.reach(queries="asked AS (SELECT i AS qid, vid + i AS vid, 32400000::BIGINT AS arrive, 300000::BIGINT AS budget, 1333::BIGINT AS speed FROM centre, (SELECT unnest([0, 1])::BIGINT AS i))")
for _name, _op, _word in (("meet_both", DataFrame.intersect, "INTERSECT"), ("reach_only_a", DataFrame.subtract, "EXCEPT"), ("reach_either", lambda a, b: a.union(b).distinct(), "UNION"), ("reach_both_all", DataFrame.unionAll, "UNION ALL")):
    register(_name, lambda s, d, f=_op: f(*_two(s, d)), f"{TWO} SELECT vid FROM iso WHERE qid = 0 {_word} SELECT vid FROM iso WHERE qid = 1")

register("service_calendar", lambda s, d: read(s, d, "orders").select((F.weekday("o_orderdate") + 1).alias("day"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).groupBy("day", "month").agg(_n()), "SELECT isodow(o_orderdate) AS day, strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n FROM orders GROUP BY ALL")


def quadkeys(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir).tiled(15)
    return net.vertices.select("vid", F.lpad(F.conv(F.col("tile").cast("string"), 10, 4), 15, "0").alias("quadkey"))


register("quadkeys", quadkeys, f"{NET}, t AS ({sql.tile_of('15')}) SELECT vid, array_to_string(list_transform(range(14, -1, -1), lambda i: CAST((tile >> (2 * i)) & 3 AS VARCHAR)), '') AS quadkey FROM t")
register("packed_departure", lambda s, d: trips.pack(networks.grid(s, d).schedule).select("u", "v", "system", F.aggregate(F.filter("trips", lambda t: t["arr"] <= expand.NINE), F.lit(-1).cast("long"), lambda a, t: F.greatest(a, t["best_dep"])).alias("dep_ms"), F.size("trips").alias("kept")), f"{NET}, o AS (SELECT u, v, system, arr_s, max(dep_s) AS dep_s FROM schedule WHERE service_day <= 5 GROUP BY ALL), k AS (SELECT * FROM o WHERE NOT EXISTS (SELECT 1 FROM o p WHERE p.u = o.u AND p.v = o.v AND p.system = o.system AND p.arr_s < o.arr_s AND p.dep_s >= o.dep_s)) SELECT u, v, system, coalesce(max(dep_s) FILTER (arr_s <= 32400) * 1000, -1) AS dep_ms, count(*) AS kept FROM k GROUP BY ALL")


def system_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = networks.grid(spark, sf_dir).edges.groupBy("v", "system").agg(_n())
    maps = counts.groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("system", "n"))).alias("m"))
    return maps.select("v", F.coalesce(F.try_element_at("m", F.lit("walk")), F.lit(0)).alias("walk"), F.size("m").alias("systems"), F.array_join(F.array_sort(F.map_keys("m")), "|").alias("names"))


register("system_map", system_map, f"{NET} SELECT v, count(*) FILTER (system = 'walk') AS walk, count(DISTINCT system) AS systems, array_to_string(list_sort(list(DISTINCT system)), '|') AS names FROM edge GROUP BY v")


# Streams and their batch forms.
def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


_LOCAL = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss")
register("win_tumbling", lambda s, d: _events(s, d).groupBy(F.window("ts", "1 hour"), "event_type").agg(_n()).select(_LOCAL("window.start").alias("begins"), "event_type", "n"), "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS begins, event_type, count(*) AS n FROM events GROUP BY ALL")
register("win_sliding", lambda s, d: _events(s, d).groupBy(F.window("ts", "2 hours", "1 hour")).agg(_n()).select(_LOCAL("window.start").alias("begins"), "n"), "SELECT strftime(date_trunc('hour', ts) - to_hours(h), '%Y-%m-%d %H:%M:%S') AS begins, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS h) GROUP BY ALL")
register("win_session", lambda s, d: _events(s, d).groupBy("user_id", F.session_window("ts", "30 minutes")).agg(_n()).select("user_id", _LOCAL("session_window.start").alias("begins"), "n"), """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS begins, count(*) AS n FROM n GROUP BY user_id, session""")


def stream_requests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests an hour, counted by a stream that has read all events."""
    hours = streams.read_events(spark, sf_dir).groupBy(F.window("ts", "1 hour")).agg(_n()).select(_LOCAL("window.start").alias("begins"), "n")
    return streams.drain(hours, "complete")


register("stream_requests", stream_requests, "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS begins, count(*) AS n FROM events GROUP BY ALL")


def stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Streamed requests joined to the costs of an answer made before."""
    net = networks.grid(spark, sf_dir)
    reach = expand.expand_whole(net, expand.query(spark, net.centre, 30)).vertices.select("vid", "cost_ms")
    asked = streams.as_queries(streams.read_events(spark, sf_dir), read(spark, sf_dir, "customer").count())
    return streams.drain(asked.join(reach, "vid").select("qid", "vid", "cost_ms"))


register("stream_static", stream_static, sql.reach(minutes=30) + " SELECT event_id AS qid, iso.vid, d AS cost_ms FROM events JOIN iso ON iso.vid = (user_id * 10) % (SELECT count(*) FROM customer)")


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events once each, though the stream reads them twice, within a watermark."""
    rows = streams.read_events(spark, sf_dir).select("event_id", "ts", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    return streams.drain(rows.withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


register("stream_dedup", stream_dedup, "SELECT event_id FROM events")


def stream_cache(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests for each vertex and quarter of an hour, and how many could reuse an answer of the same one."""
    asked = streams.read_events(spark, sf_dir)
    with_time = asked.select((F.col("user_id") * 10 % read(spark, sf_dir, "customer").count()).alias("vid"), (F.unix_millis("ts") % 86_400_000).cast("long").alias("arrive_ms"))
    found = streams.drain(streams.cached(with_time), "update")
    return found.groupBy("vid", "slot").agg(F.max("asked").alias("asked"), F.max("repeats").alias("repeats"))


register("stream_cache", stream_cache, "SELECT (user_id * 10) % (SELECT count(*) FROM customer) AS vid, epoch_us(ts) % 86400000000 // 900000000 AS slot, count(*) AS asked, count(*) - 1 AS repeats FROM events GROUP BY ALL")


def stream_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reached vertices of each request for its hour, five minutes around; each vertex and hour is answered once and kept."""
    return streams.answered(streams.read_events(spark, sf_dir), networks.grid(spark, sf_dir).with_day_before(), read(spark, sf_dir, "customer").count())


register("stream_answers", stream_answers, sql.reach(arc=sql.ARC_OF_TWO_DAYS, queries="""hour_of AS (SELECT event_id, (user_id * 10) % (SELECT count(*) FROM customer) AS place, epoch_us(ts) % 86400000000 // 3600000000 AS hour FROM events),
asked AS (SELECT place * 24 + hour AS qid, place AS vid, hour * 3600000 AS arrive, 300000::BIGINT AS budget, 1333::BIGINT AS speed FROM (SELECT DISTINCT place, hour FROM hour_of))""") + ", n AS (SELECT qid, count(*) AS reached FROM iso GROUP BY qid) SELECT event_id AS qid, place AS vid, hour, reached FROM hour_of JOIN n ON n.qid = place * 24 + hour")


def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within an hour of a click of the same user: two streams, each with a watermark."""
    one, two = (streams.read_events(spark, sf_dir).filter(F.col("event_type") == kind).select(F.col("user_id").alias(f"user_{i}"), F.col("ts").alias(f"t{i}"), F.col("event_id").alias(name)).withWatermark(f"t{i}", "10 minutes") for i, kind, name in ((1, "click", "first_id"), (2, "purchase", "second_id")))
    return streams.drain(one.join(two, F.expr("user_1 = user_2 AND t2 >= t1 AND t2 <= t1 + INTERVAL 1 HOUR")).select("first_id", "second_id"))


register("stream_interval_join", stream_interval_join, "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")


def stream_late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events an hour in a stream that drops what comes after the watermark: every seventh event comes five hours late."""
    return streams.on_time(_events(spark, sf_dir))


register("stream_late_rows", stream_late_rows, f"""WITH a AS (SELECT ts, epoch_us(ts) // 1000 AS ms, epoch_us(ts) // 1000 + CASE WHEN event_id % 7 = 0 THEN {streams.LATE_MS} ELSE 0 END AS arrived FROM events),
b AS (SELECT *, (arrived - min(arrived) OVER ()) * {streams.BATCHES} // (max(arrived) OVER () - min(arrived) OVER () + 1) AS batch FROM a),
w AS (SELECT batch, max(max(ms)) OVER (ORDER BY batch) - {streams.DELAY_MS} AS mark FROM b GROUP BY batch),
k AS (SELECT ms // 3600000 AS hour FROM b WHERE (ms // 3600000 + 1) * 3600000 > coalesce((SELECT max(mark) FROM w WHERE w.batch <= b.batch - 2), 0))
SELECT strftime(make_timestamp(hour * 3600000000), '%Y-%m-%d %H:%M:%S') AS begins, count(*) AS n FROM k GROUP BY hour""")
register("interval_join_events", lambda s, d: (e := _events(s, d)).filter("event_type = 'click'").select(F.col("user_id").alias("user"), F.col("ts").alias("t1"), F.col("event_id").alias("first_id")).join(e.filter("event_type = 'purchase'").select(F.col("user_id").alias("user"), F.col("ts").alias("t2"), F.col("event_id").alias("second_id")), "user").filter("t2 >= t1 AND t2 <= t1 + INTERVAL 1 HOUR").select("first_id", "second_id"), "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")


# Functions of one's own in SQL.
def udf_haversine(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distance of each vertex to the centre in whole metres, by a SQL function."""
    net = networks.grid(spark, sf_dir)
    name = f"haversine_{uuid.uuid4().hex[:8]}"
    spark.sql(f"CREATE TEMPORARY FUNCTION {name}(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS DOUBLE RETURN 2 * 6371000 * asin(sqrt(pow(sin(radians(y2 - y1) / 2), 2) + cos(radians(y1)) * cos(radians(y2)) * pow(sin(radians(x2 - x1) / 2), 2)))")
    centre = net.vertices.filter(F.col("vid") == net.centre).select(F.col("lon_u").alias("cx"), F.col("lat_u").alias("cy"))
    return net.vertices.crossJoin(centre).selectExpr("vid", f"CAST(round({name}(cx / 1e6D, cy / 1e6D, lon_u / 1e6D, lat_u / 1e6D)) AS BIGINT) AS metres")  # one centre


register("udf_haversine", udf_haversine, f"{NET}, c AS (SELECT lon_u / 1e6::DOUBLE AS x, lat_u / 1e6::DOUBLE AS y FROM vertex JOIN centre USING (vid)) SELECT vid, CAST(round(2 * 6371000 * asin(sqrt(pow(sin(radians(lat_u / 1e6::DOUBLE - y) / 2), 2) + cos(radians(y)) * cos(radians(lat_u / 1e6::DOUBLE)) * pow(sin(radians(lon_u / 1e6::DOUBLE - x) / 2), 2)))) AS BIGINT) AS metres FROM vertex, c")


def udf_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Metres north and east of the south-west corner, by a function over Arrow arrays."""

    @F.arrow_udf("bigint")
    def metres(micro: pa.Array, origin: pa.Array, per_degree: pa.Array) -> pa.Array:
        return pc.divide(pc.multiply(pc.subtract(micro, origin), per_degree), pa.scalar(1_000_000, pa.int64()))

    net = networks.grid(spark, sf_dir)
    along = lambda c, origin, metres_per: metres(F.col(c).cast("long"), F.lit(origin).cast("long"), F.lit(metres_per).cast("long"))
    return net.vertices.select("vid", along("lon_u", networks.LON, 67_800).alias("east_m"), along("lat_u", networks.LAT, 111_300).alias("north_m"))


register("udf_arrow", udf_arrow, f"{NET} SELECT vid, (lon_u - 13370000) * 67800 // 1000000 AS east_m, (lat_u - 52510000) * 111300 // 1000000 AS north_m FROM vertex")


def udaf_centroid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean place of the vertices of each kind, by a grouped-aggregate function over Arrow batches."""
    @F.pandas_udf("bigint")
    def mean(c: pd.Series) -> int:
        return int(c.sum() // len(c))

    return networks.grid(spark, sf_dir).vertices.groupBy("kind").agg(mean("lon_u").alias("lon_u"), mean("lat_u").alias("lat_u"))


register("udaf_centroid", udaf_centroid, f"{NET} SELECT kind, CAST(sum(lon_u) AS BIGINT) // count(*) AS lon_u, CAST(sum(lat_u) AS BIGINT) // count(*) AS lat_u FROM vertex GROUP BY kind")


def udtf_children(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Children of the tiles of zoom 14, by a table function in FROM."""

    @F.udtf(returnType="child bigint")
    class Children:
        def eval(self, key: int):
            for i in range(4):
                yield (4 * key + i,)

    name, view = (f"{n}_{uuid.uuid4().hex[:8]}" for n in ("tile_children", "tiles"))
    spark.udtf.register(name, Children)
    networks.grid(spark, sf_dir).tiled(14).vertices.select("tile").distinct().createOrReplaceTempView(view)
    return spark.sql(f"SELECT tile, child FROM {view}, LATERAL {name}(tile)")


register("udtf_children", udtf_children, f"{NET}, t AS (SELECT DISTINCT tile FROM ({sql.tile_of('14')})) SELECT tile, 4 * tile + i AS child FROM t, (SELECT unnest(range(4)) AS i)")


def udtf_isochrone(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An isochrone by a table function in FROM: all edges of a small network go to one call, as the whole-network strategy does."""
    from ..operators.kernel import Edges, expand_group

    ship(spark)

    @F.udtf(returnType="vid bigint, cost_ms bigint")
    class Isochrone:
        def __init__(self):
            self.rows, self.asked = [], None

        def eval(self, row, vid: int, arrive: int, budget: int, speed: int):
            self.rows.append(row.asDict(recursive=True))
            self.asked = vid, arrive, budget, speed

        def terminate(self):
            if self.asked is None:
                return
            vid, *asked = self.asked
            columns = {c: [r[c] for r in self.rows] for c in ("u", "v", "tile_u", "mode", "len_mm", "ride_ms", "open", "trips")}
            better, _ = expand_group(Edges(pa.table(columns)), 0, {vid: 0}, [vid], *asked)
            yield from ({vid: 0} | better).items()

    net = networks.grid(spark, sf_dir)
    name, view = (f"{n}_{uuid.uuid4().hex[:8]}" for n in ("isochrone", "arcs"))
    spark.udtf.register(name, Isochrone)
    trips.packed_edges(net).select("u", "v", F.lit(0).cast("long").alias("tile_u"), "mode", "len_mm", "ride_ms", "open", "trips").createOrReplaceTempView(view)
    return spark.sql(f"SELECT vid, cost_ms FROM {name}(TABLE({view}) WITH SINGLE PARTITION, {net.centre}, {expand.NINE}, {15 * expand.MINUTE}, {expand.SPEED})")


register("udtf_isochrone", udtf_isochrone, sql.reach() + " SELECT vid, d AS cost_ms FROM iso")


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user that come over an hour behind that user's newest one, where events arrive in the order of their value."""
    line = Window.partitionBy("user_id").orderBy("value", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = _events(spark, sf_dir).withColumn("newest", F.max("ts").over(line))
    return rows.filter(F.col("ts") < F.col("newest") - F.expr("INTERVAL 1 HOUR")).groupBy("user_id").agg(_n())


register("late_rows", late_rows, "SELECT user_id, count(*) AS n FROM (SELECT user_id, ts, max(ts) OVER (PARTITION BY user_id ORDER BY value, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS newest FROM events) WHERE ts < newest - INTERVAL 1 HOUR GROUP BY user_id")
