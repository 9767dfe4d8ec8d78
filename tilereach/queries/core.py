"""Networks, tiles, transfer times and the isochrones of every strategy."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import registry
from ..functions import address
from ..functions.transfer import cost_expr
from ..lineage import cut
from ..operators import adaptive, expand, load, stretch, trips
from ..sources import layout, networks
from . import sql

NINE_S = 32400
ZOOMS = list(range(12, 20))


def register(name: str, query, oracle: str | None = None) -> None:
    registry.register(name, query, oracle)


def centre_query(net: networks.Network, minutes: float = 15) -> DataFrame:
    return expand.query(net.vertices.sparkSession, net.centre, minutes)


def _stats(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        net = networks.NETWORKS[name](spark, sf_dir)
        v = net.vertices.agg(F.count("*").alias("v"))
        e = net.edges.agg(F.count("*").alias("e"), F.count(F.when(F.col("mode") == "csct", 1)).alias("e_csct"), F.count(F.when(F.col("mode") == "dsdt", 1)).alias("e_dsdt"))
        return v.crossJoin(e).crossJoin(net.schedule.agg(F.count("*").alias("trips")))  # one row each

    return run


for _name in ("grid", "radial"):
    register(f"net_stats_{_name}", _stats(_name), f"WITH {sql.network(_name)} SELECT (SELECT count(*) FROM vertex) v, count(*) e, count(*) FILTER (mode = 'csct') e_csct, count(*) FILTER (mode = 'dsdt') e_dsdt, (SELECT count(*) FROM schedule) trips FROM edge")


def net_mode_breakdown(spark: SparkSession, sf_dir: str) -> DataFrame:
    return networks.gated(spark, sf_dir).edges.groupBy("mode", "system").agg(F.count("*").alias("n"))


register("net_mode_breakdown", net_mode_breakdown, f"WITH {sql.network('gated')} SELECT mode, system, count(*) n FROM edge GROUP BY ALL")


def net_degree_hist(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir)
    degree = net.vertices.join(net.edges.groupBy(F.col("u").alias("vid")).agg(F.count("*").alias("d")), "vid", "left").select(F.coalesce("d", F.lit(0)).alias("degree"))
    return degree.groupBy("degree").agg(F.count("*").alias("n"))


register("net_degree_hist", net_degree_hist, f"WITH {sql.network()} SELECT degree, count(*) n FROM (SELECT vid, count(edge.u) degree FROM vertex LEFT JOIN edge ON u = vid GROUP BY vid) GROUP BY degree")


def tile_addresses(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = networks.grid(spark, sf_dir).vertices.select("vid", "lon_u", "lat_u", F.explode(F.array(F.lit(14), F.lit(15), F.lit(17))).alias("z"))
    x, y = address.tile_xy(F.col("lon_u"), F.col("lat_u"), F.col("z"))
    return every.withColumns({"x": x, "y": y}).select("vid", "z", "x", "y", address.tile_key(F.col("x"), F.col("y")).alias("key"))


_ADDRESSES = f"SELECT vid, z, {sql.tile_x('lon_u', 'z')} x, {sql.tile_y('lat_u', 'z')} y FROM vertex, (SELECT unnest({{zooms}}) z)"
register("tile_addresses", tile_addresses, f"WITH {sql.network()}, a AS ({_ADDRESSES.format(zooms='[14, 15, 17]')}) SELECT vid, z, x, y, {sql.morton('x', 'y')} AS key FROM a")


def tile_envelopes(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = networks.grid(spark, sf_dir).vertices.select("lon_u", "lat_u", F.explode(F.array(F.lit(13), F.lit(15))).alias("z"))
    x, y = address.tile_xy(F.col("lon_u"), F.col("lat_u"), F.col("z"))
    tiles = v.select("z", x.alias("x"), y.alias("y")).distinct().withColumn("b", address.tile_bounds(F.col("x"), F.col("y"), F.col("z")))
    return tiles.select("z", "x", "y", *(F.round(F.col(f"b.{c}"), 9).alias(c) for c in ("west", "south", "east", "north")))


register("tile_envelopes", tile_envelopes, f"""WITH {sql.network()}, a AS (SELECT DISTINCT z, x, y FROM ({_ADDRESSES.format(zooms='[13, 15]')}))
SELECT z, x, y, round(x / pow(2, z) * 360 - 180, 9) west, round(degrees(atan(sinh(pi() * (1 - 2 * (y + 1) / pow(2, z))))), 9) south,
  round((x + 1) / pow(2, z) * 360 - 180, 9) east, round(degrees(atan(sinh(pi() * (1 - 2 * y / pow(2, z))))), 9) north FROM a""")


def tile_pyramid(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = load.occupied_tiles(networks.grid(spark, sf_dir), ZOOMS)
    return found.groupBy("z").agg(F.count("*").alias("tiles"), F.sum("vertices").alias("vertices"), F.max("vertices").alias("max_in_tile"))


register("tile_pyramid", tile_pyramid, f"""WITH {sql.network()}, t AS (SELECT z, x, y, count(*) n FROM ({_ADDRESSES.format(zooms=str(ZOOMS))}) GROUP BY ALL)
SELECT z, count(*) tiles, CAST(sum(n) AS BIGINT) vertices, max(n) max_in_tile FROM t GROUP BY z""")


def tile_family(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each tile of zoom 14 with its parent and how many of its children are occupied."""
    net = networks.grid(spark, sf_dir)
    level = lambda z: load.occupied_tiles(net, [z]).select("tile")
    children = level(14).select(F.col("tile").alias("key"), F.explode(address.child_keys(F.col("tile"))).alias("tile")).join(level(15), "tile", "left_semi").groupBy("key").agg(F.count("*").alias("children"))
    return children.withColumn("parent", address.parent_key(F.col("key"))).select("key", "parent", "children")


register("tile_family", tile_family, f"""WITH {sql.network()}, c AS (SELECT DISTINCT tile FROM ({sql.tile_of('15')})), p AS (SELECT DISTINCT tile FROM ({sql.tile_of('14')}))
SELECT p.tile AS key, p.tile // 4 AS parent, count(*) children FROM p JOIN c ON c.tile // 4 = p.tile GROUP BY ALL""")


def adaptive_leaves(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.split(networks.grid(spark, sf_dir), 64)


_LEVELS = " UNION ALL ".join(f"SELECT {z} AS z, tile AS key, count(*) AS n FROM ({sql.tile_of(str(z))}) GROUP BY ALL" for z in range(10, 20))
register("adaptive_leaves", adaptive_leaves, f"""WITH {sql.network()}, level AS ({_LEVELS}),
leaf AS (SELECT l.* FROM level l WHERE (n <= 64 OR z = 19) AND NOT EXISTS (SELECT 1 FROM level a WHERE a.z < l.z AND a.key = l.key // CAST(pow(4, l.z - a.z) AS BIGINT) AND a.n <= 64))
SELECT z, key, n FROM leaf""")


def _centre_tile(net: networks.Network) -> DataFrame:
    return net.vertices.filter(F.col("vid") == net.centre).select("tile")


register("vertices_in_tile", lambda s, d: load.vertices_in(n := networks.grid(s, d).tiled(15), _centre_tile(n)).select("vid"), f"WITH {sql.network()}, t AS ({sql.tile_of('15')}) SELECT vid FROM t WHERE tile = (SELECT tile FROM t JOIN centre USING (vid))")
_TILED = f"WITH {sql.network()}, t AS ({sql.tile_of('15')}), c AS (SELECT tile FROM t JOIN centre USING (vid))"
register("edges_touching_tile", lambda s, d: load.edges_touching(n := networks.grid(s, d).tiled(15), _centre_tile(n)).select("eid", "u", "v"), f"{_TILED} SELECT eid, u, v FROM edge JOIN t a ON a.vid = u JOIN t b ON b.vid = v, c WHERE a.tile = c.tile OR b.tile = c.tile")
register("edges_into_tile", lambda s, d: load.edges_into(n := networks.grid(s, d).tiled(15), _centre_tile(n)).select("eid", "u", "v"), f"{_TILED} SELECT eid, u, v FROM edge JOIN t b ON b.vid = v, c WHERE b.tile = c.tile")


def vertices_in_envelope(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load.vertices_within(networks.grid(spark, sf_dir), 13.3748, 52.5141, 13.3812, 52.5183).select("vid")


register("vertices_in_envelope", vertices_in_envelope, f"WITH {sql.network()} SELECT vid FROM vertex WHERE lon_u >= 13374800 AND lon_u < 13381200 AND lat_u > 52514100 AND lat_u <= 52518300")


def snap_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir)
    points = net.vertices.filter("kind = 'stop'").select((F.col("vid") - networks.STOPS_FROM).alias("pid"), (F.col("lon_u") + 337).alias("lon_u"), (F.col("lat_u") - 411).alias("lat_u"))
    return load.snap(points, net)


register("snap_points", snap_points, f"""WITH {sql.network()}, p AS (SELECT vid - 1000000000 AS pid, lon_u + 337 AS x, lat_u - 411 AS y FROM vertex WHERE kind = 'stop')
SELECT pid, (arg_min(vid, struct_pack(d := dist2, v := vid))) AS vid, min(dist2) AS dist2 FROM (SELECT pid, vid, (x - lon_u) * (x - lon_u) + (y - lat_u) * (y - lat_u) AS dist2 FROM p, vertex) GROUP BY pid""")

register("packed_trips", lambda s, d: trips.running_best(networks.grid(s, d).schedule), f"""WITH {sql.network()}, o AS (SELECT u, v, system, arr_s, max(dep_s) dep_s FROM schedule WHERE service_day <= 5 GROUP BY ALL)
SELECT u, v, system, arr_s, dep_s AS best_dep_s FROM o WHERE NOT EXISTS (SELECT 1 FROM o p WHERE p.u = o.u AND p.v = o.v AND p.system = o.system AND p.arr_s < o.arr_s AND p.dep_s >= o.dep_s)""")


def latest_departure_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = networks.grid(spark, sf_dir).schedule.filter((F.col("service_day") <= 5) & (F.col("arr_s") <= NINE_S))
    return rows.groupBy("u", "v", "system").agg(F.max_by("dep_s", F.struct("dep_s", "arr_s")).alias("dep_s"))


register("latest_departure_asof", latest_departure_asof, f"WITH {sql.network()} SELECT u, v, system, max(dep_s) dep_s FROM schedule WHERE service_day <= 5 AND arr_s <= {NINE_S} GROUP BY ALL")


def transfer_four_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    edges = trips.packed_edges(networks.gated(spark, sf_dir))
    return edges.select("eid", "mode", cost_expr(F.lit(expand.NINE), F.lit(expand.SPEED)).alias("cost_ms"))


register("transfer_four_classes", transfer_four_classes, f"""WITH {sql.network('gated')}, {sql.ARC}
SELECT eid, edge.mode AS mode, min({sql.step('0', '32400000', '1333')}) AS cost_ms FROM edge LEFT JOIN arc e ON e.u = edge.u AND e.v = edge.v AND e.system = edge.system GROUP BY eid, edge.mode""")

#: One text for every strategy, since all have one answer.
ISO_15 = sql.reach() + " SELECT vid, d AS cost_ms FROM iso"


def _iso(strategy, network: str = "grid", change=lambda net: net, minutes: float = 15):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        net = change(networks.NETWORKS[network](spark, sf_dir))
        return strategy(net, centre_query(net, minutes)).vertices.select("vid", "cost_ms")

    return run


register("iso_whole", _iso(expand.expand_whole), ISO_15)
register("iso_vertex", _iso(expand.expand_vertices), ISO_15)
register("iso_vertex_release", _iso(lambda n, q: expand.expand_vertices(n, q, release=True)), ISO_15)
for _zoom in (14, 15, 17):
    register(f"iso_tile_z{_zoom}", _iso(lambda n, q, z=_zoom: expand.expand_tiles(n, q, z)), ISO_15)
register("iso_tile_release", _iso(lambda n, q: expand.expand_tiles(n, q, 15, release=True)), ISO_15)
register("iso_tile_capped", _iso(lambda n, q: expand.expand_tiles(n, q, 13, max_resident=200)), ISO_15)
register("iso_walk_only", _iso(expand.expand_tiles, change=lambda n: n.only_modes("csct")), sql.reach(where="mode = 'csct'") + " SELECT vid, d AS cost_ms FROM iso")
for _name in ("radial", "gated"):
    register(f"iso_{_name}", _iso(lambda n, q: expand.expand_tiles(n, q, 14), _name), sql.reach(_name) + " SELECT vid, d AS cost_ms FROM iso")


def event_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The request of every event: where, when and how long."""
    junctions = networks.read(spark, sf_dir, "customer").count()
    events = networks.read(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    day = F.date_trunc("day", "ts")
    millis = (F.unix_millis(F.col("ts").cast("timestamp")) - F.unix_millis(day.cast("timestamp"))).cast("long")
    return events.select(F.col("event_id").alias("qid"), (F.col("user_id") * 10 % junctions).alias("vid"), millis.alias("arrive_ms"), ((5 + k % 56) * expand.MINUTE).alias("budget_ms"), F.lit(expand.SPEED).cast("long").alias("speed_mm_s"))


_REQUESTS = """SELECT event_id AS qid, (user_id * 10) % (SELECT count(*) FROM customer) AS vid, epoch_us(ts) % 86400000000 // 1000 AS arrive,
    (5 + CAST(props ->> '$.k' AS BIGINT) % 56) * 60000 AS budget, 1333::BIGINT AS speed FROM events"""
EVENT_QUERIES = f"asked AS ({_REQUESTS})"


def iso_batch_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers to the requests of all events at once; a budget may reach into the day before."""
    return expand.expand_many(networks.grid(spark, sf_dir, keep=cut).with_day_before(), event_queries(spark, sf_dir), 14).vertices


register("iso_batch_events", iso_batch_events, sql.reach(queries=EVENT_QUERIES, arc=sql.ARC_OF_TWO_DAYS) + " SELECT qid, vid, d AS cost_ms FROM iso")
register("events_to_queries", event_queries, f"SELECT qid, vid, arrive AS arrive_ms, budget AS budget_ms, speed AS speed_mm_s FROM ({_REQUESTS})")


def iso_all_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The answer to the request of every event, of which there are very many; tests compare it with brute force."""
    return expand.expand_tiles(networks.grid(spark, sf_dir).with_day_before(), event_queries(spark, sf_dir), 14).vertices


def _iso_stored(network: str = "grid", zoom: int = 15, minutes: float = 15, **how):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        store = layout.stored(spark, sf_dir, network)
        return expand.expand_stored(store, expand.query(spark, store.centre, minutes), zoom, **how).vertices.select("vid", "cost_ms")

    return run


register("iso_tile_stored", _iso_stored(), ISO_15)
register("iso_tile_stored_release", _iso_stored(release=True), ISO_15)
register("iso_tile_stored_capped", _iso_stored(zoom=14, max_resident=200), ISO_15)
for _name in ("radial", "gated"):
    register(f"iso_tile_stored_{_name}", _iso_stored(_name, release=True), sql.reach(_name) + " SELECT vid, d AS cost_ms FROM iso")


def edges_into_tile_stored(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pruned read of one tile."""
    store = layout.stored(spark, sf_dir)
    at = layout.tiled(store.vertices(spark), store, 15).filter(F.col("vid") == store.centre).select("tile")
    return layout.edges_into(spark, store, at, 15, layout.few_tiles(at)).select("eid", "u", "v")


register("edges_into_tile_stored", edges_into_tile_stored, f"{_TILED} SELECT eid, u, v FROM edge JOIN t b ON b.vid = v, c WHERE b.tile = c.tile")


def tile_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What tile expansion reads of the stored network for five minutes, and what there is."""
    store = layout.stored(spark, sf_dir)
    found = expand.expand_stored(store, expand.query(spark, store.centre, 5), 15)
    tiles = spark.createDataFrame([(t,) for t in sorted({t for r in found.rounds for t in r["active"] or []})], "tile bigint")
    few = layout.few_tiles(tiles)
    read = layout.edges_into(spark, store, tiles, 15, few).agg(F.count("*").alias("edges"), F.countDistinct("tile_prefix").alias("prefixes"))
    whole = store.edges(spark).agg(F.count("*").alias("all_edges"), F.countDistinct("tile_prefix").alias("all_prefixes"))
    return read.crossJoin(whole).select(F.lit(len(few or [])).cast("long").alias("tiles"), "*")  # one row each


register("tile_reads", tile_reads, sql.reach(minutes=5) + f""", t AS ({sql.tile_of('15')}), p AS (SELECT vid, tile, tile // 64 AS prefix FROM t), l AS (SELECT DISTINCT tile FROM t JOIN iso USING (vid)),
e AS (SELECT p.* FROM edge JOIN p ON p.vid = v) SELECT (SELECT count(*) FROM l) AS tiles, count(*) FILTER (tile IN (SELECT tile FROM l)) AS edges, count(DISTINCT prefix) FILTER (tile IN (SELECT tile FROM l)) AS prefixes,
  count(*) AS all_edges, count(DISTINCT prefix) AS all_prefixes FROM e""")


def iso_by_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir)
    return expand.until_size(net, net.centre, 100)


def stretches_released(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stretches as a run with release writes them, round by round."""
    store = layout.stored(spark, sf_dir)
    return expand.expand_stored(store, expand.query(spark, store.centre), 15, release=True).stretches.select("u", "v", "from_mm", "to_mm")


register("iso_by_size", iso_by_size, sql.reach(minutes=60) + " SELECT row_number() OVER (ORDER BY d, vid) AS rank, vid, d AS cost_ms FROM iso QUALIFY rank <= 100")


def stretches(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        net = networks.NETWORKS[name](spark, sf_dir)
        queries = centre_query(net)
        found = expand.expand_tiles(net, queries, 14)
        return stretch.stretches(found.vertices, net, queries).select("u", "v", "from_mm", "to_mm")

    return run


_WALK = "((e.len_mm * 1000 + 1332) // 1333)"
#: The time left at the tail for walking, on a street or through a gate that the walk has to lie within.
STRETCH = f""", g AS (SELECT u, v, len_mm, {_WALK} AS walk, CASE WHEN mode = 'csct' THEN 900000 - d
  ELSE least(900000 - d - (32400000 - d - least(32400000 - d, to_ms)), least(32400000 - d, to_ms) - from_ms) END AS time FROM iso JOIN edge e ON e.v = iso.vid WHERE mode IN ('csct', 'csdt'))
SELECT u, v, CASE WHEN walk <= time THEN 0 ELSE greatest(0, len_mm - time * 1333 // 1000) END AS from_mm, len_mm AS to_mm FROM g WHERE time >= 0"""
for _name in ("radial", "gated"):
    register(f"stretches_{_name}", stretches(_name), sql.reach(_name) + STRETCH)


def net_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three networks as the published table of datasets has them: sizes, classes of edges, timetable and average degree."""
    found = None
    for name, build in networks.NETWORKS.items():
        net = build(spark, sf_dir)
        classes = [F.count(F.when(F.col("mode") == m, 1)).alias(f"e_{m}") for m in ("csct", "csdt", "dsct", "dsdt")]
        one = net.vertices.agg(F.count("*").alias("v")).crossJoin(net.edges.agg(F.count("*").alias("e"), *classes)).crossJoin(net.schedule.agg(F.count("*").alias("schedule")))  # one row each
        one = one.select(F.lit(name).alias("network"), "*", F.round(F.col("e") / F.col("v"), 6).alias("degree"))
        found = one if found is None else found.unionByName(one)
    return found


def _net_table(name: str) -> str:
    counts = ", ".join(f"count(*) FILTER (mode = '{m}') AS e_{m}" for m in ("csct", "csdt", "dsct", "dsdt"))
    return f"SELECT * FROM (WITH {sql.network(name)} SELECT '{name}' AS network, (SELECT count(*) FROM vertex) AS v, count(*) AS e, {counts}, (SELECT count(*) FROM schedule) AS schedule, round(count(*) / (SELECT count(*) FROM vertex), 6) AS degree FROM edge)"


register("net_table", net_table, " UNION ALL ".join(_net_table(n) for n in networks.NETWORKS))
register("stretches", stretches("grid"), sql.reach() + f" SELECT u, v, greatest(0, len_mm - ((900000 - d) * 1333) // 1000) * CAST(d + {_WALK} > 900000 AS BIGINT) AS from_mm, len_mm AS to_mm FROM iso JOIN edge e ON e.v = iso.vid WHERE mode = 'csct'")
register("stretches_released", stretches_released, registry.oracle_sql()["stretches"])
