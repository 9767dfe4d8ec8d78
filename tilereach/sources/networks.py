"""Three networks, derived from the given tables by integer arithmetic alone.

GRID is a street grid of customers with suppliers as stops; RADIAL has spokes and
rings around the hubs of nations; GATED is GRID with streets that open at hours
and shuttles without a timetable. Orders are vehicle runs, their line items the stops.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import address

STOPS_FROM = 1_000_000_000
LON, LAT = 13_370_000, 52_510_000
MOST_HOP = 16
WORKING_DAYS = 5
# Opening times of gated streets by segment, in minutes of the day.
OPENING = {"AUTOMOBILE": (360, 535), "BUILDING": (480, 1200), "FURNITURE": (420, 530), "HOUSEHOLD": (0, 1440), "MACHINERY": (540, 1020)}
# Directions of the eight spokes, in thousandths.
SPOKES = ((1000, 0), (707, 707), (0, 1000), (-707, 707), (-1000, 0), (-707, -707), (0, -1000), (707, -707))
# Codes of the systems within an edge id.
SYSTEMS = ("walk", "access", "1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW", "gate", "shuttle")

DAY_S = 86_400


@dataclass(frozen=True)
class Network:
    """vertices(vid, kind, lon_u, lat_u), edges(eid, u, v, system, mode, len_mm, ride_ms, open), schedule(u, v, system, service_day, dep_s, arr_s)."""

    name: str
    vertices: DataFrame
    edges: DataFrame
    schedule: DataFrame
    centre: int

    def only_modes(self, *modes: str) -> Network:
        return replace(self, edges=self.edges.filter(F.col("mode").isin(*modes)))

    def without_system(self, system: str) -> Network:
        return replace(self, edges=self.edges.filter(F.col("system") != system))

    def with_day_before(self) -> Network:
        """Trips and openings of the day before as well, at times below zero; every working day has one timetable here."""
        shifted = self.schedule.withColumns({c: F.col(c) - DAY_S for c in ("dep_s", "arr_s")})
        # What is open through midnight is one interval.
        on = F.coalesce(F.get(F.filter("open", lambda i: i["a"] == 0), F.lit(0))["b"], F.lit(0).cast("long"))
        earlier = F.transform("open", lambda i: F.struct((i["a"] - 1000 * DAY_S).alias("a"), F.when(i["b"] == 1000 * DAY_S, on).otherwise(i["b"] - 1000 * DAY_S).alias("b")))
        return replace(self, edges=self.edges.withColumn("open", F.concat(earlier, "open")), schedule=self.schedule.unionByName(shifted.select(self.schedule.columns)))

    def tiled(self, zoom: int) -> Network:
        """Vertices with their tile, edges with those of both ends."""
        own = self.vertices.withColumn("tile", address.point_key(F.col("lon_u"), F.col("lat_u"), zoom))
        at = own.select("vid", "tile").hint("merge")  # the size of its file says little of its rows, so it is not broadcast
        edges = self.edges.join(at.withColumnsRenamed({"vid": "u", "tile": "tile_u"}), "u").join(at.withColumnsRenamed({"vid": "v", "tile": "tile_v"}), "v")
        return replace(self, vertices=own, edges=edges)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def div(a: Column, b: int | Column) -> Column:
    """Integer division towards zero."""
    return F.try_divide(a - F.try_mod(a, F.lit(b) if isinstance(b, int) else b), F.lit(b) if isinstance(b, int) else b).cast("long")


def cents(column: str) -> Column:
    return F.round(F.col(column) * 100).cast("long")


def edge_id(u: Column, v: Column, system: Column) -> Column:
    """A number for each (u, v, system): vertices below 2^28, stops apart by the lowest bit."""
    compact = lambda c: F.when(c >= STOPS_FROM, (c - STOPS_FROM) * 2 + 1).otherwise(c * 2)
    code = F.create_map(*(F.lit(x) for i, s in enumerate(SYSTEMS) for x in (s, i)))[system]
    return (compact(u) * (1 << 29) + compact(v)) * 16 + code


NO_OPENING = "CAST(NULL AS ARRAY<STRUCT<a: BIGINT, b: BIGINT>>)"


def _finish(edges: DataFrame) -> DataFrame:
    return edges.select(edge_id(F.col("u"), F.col("v"), F.col("system")).alias("eid"), "u", "v", "system", "mode", "len_mm", "ride_ms", "open")


def _street(pairs: DataFrame, system: str = "walk", mode: str = "csct", opening: Column | None = None) -> DataFrame:
    """Both directions of pairs (u, v, len_mm)."""
    both = pairs.withColumn("open", opening if opening is not None else F.expr(NO_OPENING)).select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e"), "len_mm", "open")
    return both.select("e.u", "e.v", F.lit(system).alias("system"), F.lit(mode).alias("mode"), F.col("len_mm").cast("long"), F.lit(None).cast("long").alias("ride_ms"), "open")


def _transit(schedule: DataFrame) -> DataFrame:
    return schedule.select("u", "v", "system").distinct().select("u", "v", "system", F.lit("dsdt").alias("mode"), F.lit(None).cast("long").alias("len_mm"), F.lit(None).cast("long").alias("ride_ms"), F.expr(NO_OPENING).alias("open"))


def runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hops of vehicle runs: (from_stop, to_stop, system, service_day, dep_s, arr_s), all of them."""
    visits = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", (60 + 5 * F.col("l_quantity").cast("long")).alias("leg"))
    orders = read(spark, sf_dir, "orders").select("o_orderkey", (18000 + cents("o_totalprice") % 68400).alias("first_s"), (F.weekday("o_orderdate") + 1).alias("service_day"), F.col("o_orderpriority").alias("system"))
    line = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    chained = visits.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    chained = chained.withColumns({"to_stop": F.lead("l_suppkey").over(line), "arr_s": F.col("first_s") + F.sum("leg").over(line.rowsBetween(Window.unboundedPreceding, 0))})
    return chained.filter("to_stop IS NOT NULL AND to_stop <> l_suppkey").select(F.col("l_suppkey").alias("from_stop"), "to_stop", "system", "service_day", (F.col("arr_s") - F.col("leg")).alias("dep_s"), "arr_s")


def _schedule(hops: DataFrame, cells: DataFrame, most: int) -> DataFrame:
    """Hops between stops whose cells (stop, cx, cy) are near enough."""
    near = hops.join(cells.withColumnsRenamed({"stop": "from_stop", "cx": "ax", "cy": "ay"}), "from_stop").join(cells.withColumnsRenamed({"stop": "to_stop", "cx": "bx", "cy": "by"}), "to_stop")
    near = near.filter(F.abs(F.col("ax") - F.col("bx")) + F.abs(F.col("ay") - F.col("by")) <= most)
    return near.select((F.col("from_stop") + STOPS_FROM).alias("u"), (F.col("to_stop") + STOPS_FROM).alias("v"), "system", "service_day", "dep_s", "arr_s")


def _length(h: Column) -> Column:
    return 60000 + h % 40000


@dataclass(frozen=True)
class _Grid:
    width: int
    junctions: DataFrame
    stops: DataFrame
    pairs: DataFrame


def _grid(spark: SparkSession, sf_dir: str) -> _Grid:
    customers = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("vid"), cents("c_acctbal").alias("cents"), F.col("c_mktsegment").alias("segment"))
    count = customers.count()
    width = max(1, int(count**0.5))
    width += width * width < count
    junctions = customers.withColumns({"gx": F.col("vid") % width, "gy": div(F.col("vid"), width)})
    stops = read(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("stop"), "s_nationkey", (15 * F.col("s_suppkey") + 7).alias("host"))
    stops = stops.withColumns({"cx": F.col("host") % width, "cy": div(F.col("host"), width)})
    beside = F.when(F.col("gx") < width - 1, F.array(F.col("vid") + 1, F.col("vid") + width)).otherwise(F.array(F.col("vid") + width))
    pairs = junctions.select(F.col("vid").alias("u"), F.col("cents").alias("cents_u"), "segment", F.explode(beside).alias("v"))
    pairs = pairs.join(junctions.select(F.col("vid").alias("v"), F.col("cents").alias("cents_v")), "v").withColumn("h", F.abs(F.col("cents_u") + F.col("cents_v")))
    return _Grid(width, junctions, stops, pairs.select("u", "v", "h", "segment"))


def grid(spark: SparkSession, sf_dir: str, keep: Callable[[DataFrame], DataFrame] = lambda frame: frame) -> Network:
    """``keep`` is applied to the schedule before the edges are made from it, so that it can be written once."""
    g = _grid(spark, sf_dir)
    place = lambda x, y: ((LON + 1000 * F.col(x)).alias("lon_u"), (LAT + 700 * F.col(y)).alias("lat_u"))
    junctions = g.junctions.select("vid", F.lit("junction").alias("kind"), *place("gx", "gy"))
    stops = g.stops.select((F.col("stop") + STOPS_FROM).alias("vid"), F.lit("stop").alias("kind"), *place("cx", "cy")).withColumns({"lon_u": F.col("lon_u") + 200, "lat_u": F.col("lat_u") + 150})
    schedule = keep(_schedule(runs(spark, sf_dir), g.stops.select("stop", "cx", "cy"), MOST_HOP))
    streets = _street(g.pairs.filter("h % 5 <> 0").select("u", "v", _length(F.col("h")).alias("len_mm")))
    access = _street(g.stops.select((F.col("stop") + STOPS_FROM).alias("u"), F.col("host").alias("v"), F.lit(20000).alias("len_mm")), "access")
    return Network("grid", junctions.unionByName(stops), _finish(streets.unionByName(access).unionByName(_transit(schedule))), schedule, g.width // 2 * g.width + g.width // 2)


def gated(spark: SparkSession, sf_dir: str, keep: Callable[[DataFrame], DataFrame] = lambda frame: frame) -> Network:
    base, g = grid(spark, sf_dir, keep), _grid(spark, sf_dir)
    hours = F.create_map(*(x for k, (a, b) in OPENING.items() for x in (F.lit(k), F.array(F.struct(F.lit(a * 60000).cast("long").alias("a"), F.lit(b * 60000).cast("long").alias("b"))))))
    gates = g.pairs.filter("h % 5 = 0").select("u", "v", _length(F.col("h")).alias("len_mm"), "segment")
    gates = _street(gates, "gate", "csdt", hours[F.col("segment")])
    one, two = (g.stops.select("s_nationkey", *(F.col(c).alias(f"{c}{i}") for c in ("stop", "cx", "cy"))) for i in "12")
    apart = F.abs(F.col("cx1") - F.col("cx2")) + F.abs(F.col("cy1") - F.col("cy2"))
    # Suppliers of a nation within 16 cells of each other: cells of side 16 meet their neighbours only.
    block = lambda i: (div(F.col(f"cx{i}"), MOST_HOP).alias("bx"), div(F.col(f"cy{i}"), MOST_HOP).alias("by"))
    around = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)))
    spread = one.select("*", F.explode(around).alias("d")).select("*", (block("1")[0] + F.col("d.i")).alias("bx"), (block("1")[1] + F.col("d.j")).alias("by")).drop("d")
    shuttles = spread.join(two.select("*", *block("2")), ["s_nationkey", "bx", "by"]).filter("stop1 <> stop2").filter(apart <= MOST_HOP)
    shuttles = shuttles.select(
        (F.col("stop1") + STOPS_FROM).alias("u"), (F.col("stop2") + STOPS_FROM).alias("v"), F.lit("shuttle").alias("system"), F.lit("dsct").alias("mode"),
        F.lit(None).cast("long").alias("len_mm"), (45000 + 4000 * apart).cast("long").alias("ride_ms"), F.expr(NO_OPENING).alias("open"),
    )
    return replace(base, name="gated", edges=base.edges.unionByName(_finish(gates.unionByName(shuttles))))


def radial(spark: SparkSession, sf_dir: str, keep: Callable[[DataFrame], DataFrame] = lambda frame: frame) -> Network:
    nations = read(spark, sf_dir, "nation").select("n_nationkey", F.col("n_regionkey").cast("long").alias("rx"), div(F.col("n_nationkey").cast("long"), 5).alias("ry"))
    customers = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("vid"), F.col("c_nationkey").alias("n_nationkey"), cents("c_acctbal").alias("cents"))
    ranked = customers.withColumn("rank", (F.row_number().over(Window.partitionBy("n_nationkey").orderBy("vid")) - 1).cast("long"))
    ranked = ranked.withColumns({"spoke": F.col("rank") % 8, "ring": div(F.col("rank"), 8) + 1})
    pitch = int(ranked.agg(F.max("rank")).first()[0] or 0) // 8 + 2
    step = F.array(*(F.struct(F.lit(x).cast("long").alias("x"), F.lit(y).cast("long").alias("y")) for x, y in SPOKES))
    direction = F.element_at(step, (F.col("spoke") + 1).cast("int"))
    junctions = ranked.join(F.broadcast(nations), "n_nationkey").withColumns({
        "lon_u": LON + F.col("rx") * (1200 * pitch) + div(F.col("ring") * direction["x"] * 6, 10),
        "lat_u": LAT + F.col("ry") * (800 * pitch) + div(F.col("ring") * direction["y"] * 4, 10),
    })
    key = junctions.select("n_nationkey", "rank", "vid", "cents")
    outward = F.struct((F.col("rank") + 8).alias("to"))
    around = F.struct((F.col("rank") - F.col("spoke") + (F.col("spoke") + 1) % 8).alias("to"))
    ahead = F.when(F.col("ring") % 2 == 1, F.array(outward, around)).otherwise(F.array(outward))
    pairs = junctions.select("n_nationkey", F.col("vid").alias("u"), F.col("cents").alias("cents_u"), F.explode(ahead).alias("t")).select("n_nationkey", "u", "cents_u", F.col("t.to").alias("rank"))
    pairs = pairs.join(key.select("n_nationkey", "rank", F.col("vid").alias("v"), F.col("cents").alias("cents_v")), ["n_nationkey", "rank"])
    streets = _street(pairs.select("u", "v", _length(F.abs(F.col("cents_u") + F.col("cents_v"))).alias("len_mm")))
    hubs = junctions.filter("rank = 0").select("vid", "rx", "ry")
    # Hubs are at most the rows of the nation table.
    beside = hubs.select(F.col("vid").alias("u"), F.explode(F.array(F.struct((F.col("rx") + 1).alias("rx"), F.col("ry").alias("ry")), F.struct(F.col("rx").alias("rx"), (F.col("ry") + 1).alias("ry")))).alias("t")).select("u", "t.rx", "t.ry")
    connectors = _street(beside.join(hubs.withColumnRenamed("vid", "v"), ["rx", "ry"]).select("u", "v", F.lit(400000).alias("len_mm")))
    sizes = ranked.groupBy("n_nationkey").agg(F.count("*").alias("n"))
    order = Window.partitionBy("n_nationkey").orderBy("stop")
    stops = read(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("stop"), F.col("s_nationkey").alias("n_nationkey")).withColumn("r", F.row_number().over(order) - 1)
    stops = stops.join(sizes, "n_nationkey").withColumn("rank", (F.col("r") * 8 % F.col("n")).cast("long")).join(junctions.select("n_nationkey", "rank", F.col("vid").alias("host"), "lon_u", "lat_u", "rx", "ry"), ["n_nationkey", "rank"])
    schedule = keep(_schedule(runs(spark, sf_dir), stops.select("stop", F.col("rx").alias("cx"), F.col("ry").alias("cy")), 1))
    access = _street(stops.select((F.col("stop") + STOPS_FROM).alias("u"), F.col("host").alias("v"), F.lit(20000).alias("len_mm")), "access")
    vertices = junctions.select("vid", F.lit("junction").alias("kind"), "lon_u", "lat_u").unionByName(stops.select((F.col("stop") + STOPS_FROM).alias("vid"), F.lit("stop").alias("kind"), (F.col("lon_u") + 200).alias("lon_u"), (F.col("lat_u") + 150).alias("lat_u")))
    centre = junctions.filter("n_nationkey = 12 AND rank = 0").select("vid").first()
    return Network("radial", vertices, _finish(streets.unionByName(connectors).unionByName(access).unionByName(_transit(schedule))), schedule, centre[0] if centre else 0)


NETWORKS = {"grid": grid, "radial": radial, "gated": gated}
