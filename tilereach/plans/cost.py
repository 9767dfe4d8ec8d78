"""Requests, resident vertices and edges over time, bytes and time, all from an answer.

The cost-ordered loop settles vertices by (cost, vid). Every measure follows from that
order and the network by joins and sums, for all zooms and, since the run for a smaller
budget is a prefix of that for a larger one, for all budgets and sizes at once. Ranks
and running sums are taken within bands and shifted by the bands before, so that no
task holds the order of a whole query.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import address
from ..lineage import cut
from ..operators.trips import running_best
from ..sources.networks import Network

COST_BAND = 1 << 14
STEP_BAND = 1 << 12
# Bytes of a resident vertex, edge and trip in the model.
VERTEX_BYTES, EDGE_BYTES, TRIP_BYTES = 48, 64, 16


def settle_steps(vertices: DataFrame) -> DataFrame:
    """(qid, vid, cost_ms, step) with step from 1 in order of cost and vid."""
    rows = vertices.withColumn("band", F.floor(F.col("cost_ms") / COST_BAND))
    before = Window.partitionBy("qid").orderBy("band").rowsBetween(Window.unboundedPreceding, -1)
    sizes = rows.groupBy("qid", "band").agg(F.count("*").alias("n")).select("qid", "band", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    own = F.row_number().over(Window.partitionBy("qid", "band").orderBy("cost_ms", "vid"))
    return rows.withColumn("own", own).join(sizes, ["qid", "band"]).select("qid", "vid", "cost_ms", (F.col("own") + F.col("base")).alias("step"))


def cut_steps(vertices: DataFrame) -> DataFrame:
    """The steps, written once for the many measures that read them."""
    return cut(settle_steps(vertices))


def running(deltas: DataFrame, keys: list[str], value: str, name: str) -> DataFrame:
    """Running sum of (keys, step, value) by step, one row for each step that has a value."""
    rows = cut(deltas.groupBy(*keys, "step").agg(F.sum(value).alias("delta")).withColumn("band", F.floor(F.col("step") / STEP_BAND)))
    before = Window.partitionBy(*keys).orderBy("band").rowsBetween(Window.unboundedPreceding, -1)
    sums = rows.groupBy(*keys, "band").agg(F.sum("delta").alias("n")).select(*keys, "band", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    own = F.sum("delta").over(Window.partitionBy(*keys, "band").orderBy("step"))
    return rows.withColumn("own", own).join(sums, [*keys, "band"]).select(*keys, "step", (F.col("own") + F.col("base")).alias(name))


def tiles_of(net: Network, zooms: list[int]) -> DataFrame:
    """(z, vid, tile). Merged with, not broadcast: the size that Spark expects is that of the vertices' file, whatever the zooms."""
    every = net.vertices.select("vid", "lon_u", "lat_u", F.explode(F.array(*map(F.lit, zooms))).alias("z"))
    return every.select("z", "vid", address.point_key(F.col("lon_u"), F.col("lat_u"), F.col("z")).alias("tile")).hint("merge")


def load_steps(steps: DataFrame, tiles: DataFrame) -> DataFrame:
    """(qid, z, tile, step): when each tile is asked for."""
    return steps.join(tiles, "vid").groupBy("qid", "z", "tile").agg(F.min("step").alias("step"))


def _neighbours(net: Network) -> DataFrame:
    """(vid, other): every vertex with itself and the other end of each of its edges."""
    pairs = net.edges.select("u", "v")
    ends = pairs.select(F.col("u").alias("vid"), F.col("v").alias("other")).unionByName(pairs.select(F.col("v").alias("vid"), F.col("u").alias("other")))
    return ends.unionByName(net.vertices.select("vid", F.col("vid").alias("other"))).distinct()


def tile_enter_steps(loads: DataFrame, tiles: DataFrame, net: Network) -> DataFrame:
    """(qid, z, vid, step): a vertex is resident from the first load of a tile that holds it or a neighbour."""
    at = tiles.withColumnRenamed("vid", "other").join(loads, ["z", "tile"])
    return _neighbours(net).join(at.hint("merge"), "other").groupBy("qid", "z", "vid").agg(F.min("step").alias("step"))


def vertex_enter_steps(steps: DataFrame, net: Network) -> DataFrame:
    """(qid, vid, step): a vertex is discovered with the first settled head of its edges; the query vertex on its own."""
    heads = net.edges.select(F.col("u").alias("vid"), F.col("v")).join(steps.select("qid", F.col("vid").alias("v"), "step"), "v").select("qid", "vid", "step")
    return heads.unionByName(steps.select("qid", "vid", "step")).groupBy("qid", "vid").agg(F.min("step").alias("step"))


def leave_steps(steps: DataFrame, net: Network) -> DataFrame:
    """(qid, vid, step): the step after which all edges out of a settled vertex have been looked at; none if one never is."""
    out = steps.select("qid", "vid", F.col("step").alias("own")).join(net.edges.select(F.col("u").alias("vid"), "v"), "vid", "left")
    seen = out.join(steps.select("qid", F.col("vid").alias("v"), F.col("step").alias("head")), ["qid", "v"], "left")
    last = seen.groupBy("qid", "vid").agg(F.max("own").alias("own"), F.max("head").alias("head"), F.max((F.col("v").isNotNull() & F.col("head").isNull()).cast("int")).alias("open"))
    return last.filter("open = 0").select("qid", "vid", F.greatest("own", "head").alias("step"))


def vertex_traces(steps: DataFrame, net: Network, zooms: list[int], loads: DataFrame | None = None) -> DataFrame:
    """(qid, strategy, z, step, keep, release): resident vertices after each change, with and without release.

    Within a step all arrivals come before all departures. z is null for the vertex strategy.
    """
    tiles = tiles_of(net, zooms)
    loads = load_steps(steps, tiles) if loads is None else loads
    tile = tile_enter_steps(loads, tiles, net).select("qid", F.lit("tile").alias("strategy"), "z", "vid", "step")
    enter = cut(tile.unionByName(vertex_enter_steps(steps, net).select("qid", F.lit("vertex").alias("strategy"), F.lit(-1).alias("z"), "vid", "step")))
    kinds = enter.select("qid", "strategy", "z").distinct()
    leave = cut(leave_steps(steps, net)).join(kinds, "qid")
    one = enter.select("qid", "strategy", "z", "step", F.lit(1).alias("enter"), F.lit(0).alias("leave"))
    both = one.unionByName(leave.select("qid", "strategy", "z", (F.col("step") + 1).alias("step"), F.lit(0).alias("enter"), F.lit(1).alias("leave")))
    keys = ["qid", "strategy", "z"]
    found = running(both.withColumn("x", F.col("enter") * (1 << 31) + F.col("leave")), keys, "x", "x")
    entered, left = F.shiftright("x", 31), F.col("x").bitwiseAND(F.lit((1 << 31) - 1))
    return found.select(*keys, "step", entered.alias("keep"), (entered - left).alias("release"))


def limits(steps: DataFrame, budgets_ms: list[int]) -> DataFrame:
    """(qid, budget_ms, last): the last step within each budget."""
    asked = F.explode(F.array(*(F.lit(b).cast("long") for b in budgets_ms))).alias("budget_ms")
    return cut(steps.select("qid", "cost_ms", asked).groupBy("qid", "budget_ms").agg(F.count(F.when(F.col("cost_ms") <= F.col("budget_ms"), 1)).alias("last")))


def peaks(traces: DataFrame, last: DataFrame, by: str) -> DataFrame:
    """(qid, by, strategy, z, peak, peak_release) up to each limit of ``last`` (qid, by, last)."""
    return traces.join(last, "qid").filter("step <= last").groupBy("qid", by, "strategy", "z").agg(F.max("keep").alias("peak"), F.max("release").alias("peak_release"))


def requests(steps: DataFrame, net: Network, zooms: list[int], last: DataFrame, by: str, loads: DataFrame | None = None) -> DataFrame:
    """(qid, by, strategy, z, requests): one for the network, one a vertex, one a tile."""
    loads = load_steps(steps, tiles_of(net, zooms)) if loads is None else loads
    loads = loads.join(last, "qid").groupBy("qid", by, "z").agg(F.count(F.when(F.col("step") <= F.col("last"), 1)).alias("requests"))
    tile = loads.select("qid", by, F.lit("tile").alias("strategy"), "z", "requests")
    vertex = last.select("qid", by, F.lit("vertex").alias("strategy"), F.lit(-1).alias("z"), F.col("last").alias("requests"))
    return tile.unionByName(vertex).unionByName(last.select("qid", by, F.lit("whole").alias("strategy"), F.lit(-1).alias("z"), F.lit(1).cast("long").alias("requests")))


def edge_enter_steps(steps: DataFrame, net: Network, zooms: list[int], loads: DataFrame | None = None) -> DataFrame:
    """(qid, strategy, z, eid, u, v, system, step): when each edge comes into memory.

    With tiles that is the first load of a tile that holds one of its ends, with vertices
    the step of its head. The whole network comes at the first step.
    """
    tiles, named = tiles_of(net, zooms), net.edges.select("eid", "u", "v", "system")
    loads = load_steps(steps, tiles) if loads is None else loads
    ends = named.select("*", F.explode(F.array("u", "v")).alias("vid")).join(tiles, "vid").join(loads, ["z", "tile"])
    tile = ends.groupBy("qid", "z", "eid", "u", "v", "system").agg(F.min("step").alias("step")).select("qid", F.lit("tile").alias("strategy"), "z", "eid", "u", "v", "system", "step")
    vertex = named.join(steps.select("qid", F.col("vid").alias("v"), "step"), "v").select("qid", F.lit("vertex").alias("strategy"), F.lit(-1).alias("z"), "eid", "u", "v", "system", "step")
    whole = named.crossJoin(steps.select("qid").distinct()).select("qid", F.lit("whole").alias("strategy"), F.lit(-1).alias("z"), "eid", "u", "v", "system", F.lit(1).cast("long").alias("step"))  # one row a query
    return tile.unionByName(vertex).unionByName(whole)


def edge_traces(steps: DataFrame, net: Network, zooms: list[int]) -> DataFrame:
    """(qid, strategy, z, step, keep, release): resident edges after each change; with release an edge leaves after the step that looked at it."""
    enter = cut(edge_enter_steps(steps, net, zooms))
    heads = steps.select("qid", F.col("vid").alias("v"), (F.col("step") + 1).alias("at"))
    leave = enter.join(heads, ["qid", "v"]).select("qid", "strategy", "z", F.col("at").alias("step"), F.lit(1).cast("long").alias("x"))
    keys = ["qid", "strategy", "z"]
    both = enter.select(*keys, "step", F.lit(1 << 31).alias("x")).unionByName(leave)
    found = running(both, keys, "x", "x")
    entered, left = F.shiftright("x", 31), F.col("x").bitwiseAND(F.lit((1 << 31) - 1))
    return found.select(*keys, "step", entered.alias("keep"), (entered - left).alias("release"))


def fetched(steps: DataFrame, net: Network, zooms: list[int], last: DataFrame, by: str, loads: DataFrame | None = None) -> DataFrame:
    """(qid, by, strategy, z, rows, trips): edges that came into memory up to each limit, and the packed trips on them."""
    trips = running_best(net.schedule).groupBy("u", "v", "system").agg(F.count("*").alias("trips"))
    enter = edge_enter_steps(steps, net, zooms, loads).join(trips, ["u", "v", "system"], "left").join(last, "qid")
    inside = F.col("step") <= F.col("last")
    return enter.groupBy("qid", by, "strategy", "z").agg(F.count(F.when(inside, 1)).alias("rows"), F.coalesce(F.sum(F.when(inside, F.col("trips"))), F.lit(0)).alias("trips"))


def relaxations(steps: DataFrame, net: Network, last: DataFrame, by: str) -> DataFrame:
    """(qid, by, relaxations): edges that were looked at up to each limit, one for each edge into a settled vertex, whatever the strategy."""
    looked = net.edges.select("v").join(steps.select("qid", F.col("vid").alias("v"), "step"), "v").join(last, "qid")
    return looked.groupBy("qid", by).agg(F.count(F.when(F.col("step") <= F.col("last"), 1)).alias("relaxations"))


def model_bytes(vertices: Column, edges: Column, trips: Column) -> Column:
    return vertices * VERTEX_BYTES + edges * EDGE_BYTES + trips * TRIP_BYTES


def plateaus(trace: DataFrame, column: str) -> DataFrame:
    """(qid, plateau_id, first_step, last_step, value) of a value that only grows, as resident vertices without release, in a trace (qid, step, column).

    last_step is null for the last one. There is one row for each load, so the rows of a query are few.
    """
    first = trace.groupBy("qid", column).agg(F.min("step").alias("first_step"))
    line = Window.partitionBy("qid").orderBy("first_step")
    return first.select("qid", F.row_number().over(line).cast("long").alias("plateau_id"), "first_step", (F.lead("first_step").over(line) - 1).alias("last_step"), column)


def predicted_ms(requests: Column, rows: Column, relaxations: Column, latency_ms: float, row_us: float, relax_us: float) -> Column:
    return requests * latency_ms + rows * row_us / 1000 + relaxations * relax_us / 1000


def block_fill(net: Network, zooms: list[int], rows_per_block: int) -> DataFrame:
    """(layout, z, blocks, rows): blocks of the edge table that hold one tile's edges, on the average tile.

    Two layouts: edges by id, as they come, and edges by the Morton key of their head.
    """
    fine = address.point_key(F.col("lon_u"), F.col("lat_u"), 19).alias("fine")
    at = net.edges.select("eid", F.col("v").alias("vid")).join(net.vertices.select("vid", "lon_u", "lat_u", fine), "vid")
    order = {"by id": [F.col("eid")], "by tile": [F.col("fine"), F.col("eid")]}
    tiles = tiles_of(net, zooms)
    found = None
    for layout, columns in order.items():
        # Ranks within coarse ranges of the order, shifted by the ranges before.
        coarse = F.floor(F.col("eid") / (1 << 43)) if layout == "by id" else F.shiftright("fine", 16)
        rows = at.withColumn("coarse", coarse)
        before = Window.orderBy("coarse").rowsBetween(Window.unboundedPreceding, -1)
        base = rows.groupBy("coarse").agg(F.count("*").alias("n")).select("coarse", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
        own = F.row_number().over(Window.partitionBy("coarse").orderBy(*columns))
        blocks = rows.withColumn("own", own).join(base, "coarse").select("vid", F.floor((F.col("own") + F.col("base") - 1) / rows_per_block).alias("block"))
        one = blocks.join(tiles, "vid").groupBy("z", "tile").agg(F.countDistinct("block").alias("b"), F.count("*").alias("r")).groupBy("z").agg(F.sum("b").alias("blocks"), F.sum("r").alias("rows")).select(F.lit(layout).alias("layout"), "z", "blocks", "rows")
        found = one if found is None else found.unionByName(one)
    return found
