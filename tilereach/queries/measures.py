"""Cost measures over zooms, budgets and sizes, and what they say about the strategies."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import registry
from ..lineage import cut
from ..operators import circle, expand, load, stretch
from ..plans import cost, runtime, tune
from ..sources import networks
from . import sql

MINUTES = [5, 10, 15, 30, 45, 60]
BUDGETS = [m * expand.MINUTE for m in MINUTES]
ZOOMS = list(range(13, 20))
SIZES = [50, 100, 200, 400, 800, 1600]
# Model constants: one request, one row fetched, one edge looked at.
LATENCY_MS, ROW_US, RELAX_US = 2.0, 1.0, 0.5
LATENCIES = [0.1, 0.5, 2.0, 10.0]
CAPS = [500, 1000, 1500, 2000]

register = registry.register


def settled(net: networks.Network, minutes: float = 60) -> DataFrame:
    return cost.cut_steps(expand.expand_tiles(net, expand.query(net.vertices.sparkSession, net.centre, minutes), 13).vertices)


def _grid(spark: SparkSession, sf_dir: str, name: str = "grid") -> tuple[networks.Network, DataFrame]:
    """A network and its settled order of an hour, made from the tables for each query; nothing is kept by the name of a folder."""
    net = runtime.build(spark, sf_dir, name)
    return net, settled(net)


def _mins(frame: DataFrame) -> DataFrame:
    return frame.withColumn("mins", (F.col("budget_ms") / expand.MINUTE).cast("int"))


_Z = "SELECT unnest([13, 14, 15, 16, 17, 18, 19]) AS z"
def steps_sql(name: str = "grid") -> str:
    """The settled order of a network and all its closed-form measures."""
    return f"""{sql.reach(name, minutes=60)},
s AS (SELECT vid, d, row_number() OVER (ORDER BY d, vid) AS step FROM iso),
mins AS (SELECT unnest({MINUTES}) AS mins), lim AS (SELECT mins, (SELECT count(*) FROM s WHERE d <= mins * 60000) AS last FROM mins),
t AS (SELECT z, vid, {sql.morton('tx', 'ty')} AS tile FROM (SELECT z, vid, {sql.tile_x('lon_u', 'z')} AS tx, {sql.tile_y('lat_u', 'z')} AS ty FROM vertex, ({_Z}))),
ld AS (SELECT z, tile, min(step) AS step FROM s JOIN t USING (vid) GROUP BY ALL),
nb AS (SELECT u AS vid, v AS other FROM edge UNION SELECT v, u FROM edge UNION SELECT vid, vid FROM vertex),
en AS (
  SELECT 'tile' AS strategy, z, nb.vid, min(ld.step) AS step FROM nb JOIN t ON t.vid = nb.other JOIN ld USING (z, tile) GROUP BY ALL
  UNION ALL SELECT 'vertex', -1, vid, min(step) FROM (SELECT u AS vid, step FROM edge JOIN s ON s.vid = edge.v UNION ALL SELECT vid, step FROM s) GROUP BY vid),
lv AS (SELECT s.vid, greatest(any_value(s.step), coalesce(max(h.step), 0)) AS step FROM s LEFT JOIN edge ON edge.u = s.vid LEFT JOIN s h ON h.vid = edge.v GROUP BY s.vid HAVING count(edge.v) = count(h.step)),
kind AS (SELECT DISTINCT strategy, z FROM en),
delta AS (
  SELECT strategy, z, step, sum(a) AS a, sum(b) AS b FROM (
    SELECT strategy, z, step, 1 AS a, 0 AS b FROM en UNION ALL SELECT strategy, z, step + 1, 0, 1 FROM kind, lv) GROUP BY ALL),
trace AS (SELECT strategy, z, step, CAST(sum(a) OVER w AS BIGINT) AS keep, CAST(sum(a - b) OVER w AS BIGINT) AS release FROM delta WINDOW w AS (PARTITION BY strategy, z ORDER BY step)),
peak AS (SELECT mins, strategy, z, max(keep) AS peak, max(release) AS peak_release FROM lim JOIN trace ON step <= last GROUP BY ALL),
req AS (
  SELECT mins, 'tile' AS strategy, z, count(*) FILTER (step <= last) AS requests FROM lim, ld GROUP BY mins, z
  UNION ALL SELECT mins, 'vertex', -1, last FROM lim UNION ALL SELECT mins, 'whole', -1, 1 FROM lim),
tr AS (SELECT u, v, system, count(*) AS trips FROM (
  SELECT o.* FROM (SELECT u, v, system, arr_s, max(dep_s) AS dep_s FROM schedule WHERE service_day <= 5 GROUP BY ALL) o
  QUALIFY dep_s > coalesce(max(dep_s) OVER (PARTITION BY u, v, system ORDER BY arr_s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1)) GROUP BY ALL),
ee AS (
  SELECT 'tile' AS strategy, z, eid, v, min(step) AS step FROM (SELECT z, eid, edge.v, ld.step FROM edge JOIN t ON t.vid = edge.u JOIN ld USING (z, tile) UNION ALL SELECT z, eid, edge.v, ld.step FROM edge JOIN t ON t.vid = edge.v JOIN ld USING (z, tile)) GROUP BY ALL
  UNION ALL SELECT 'vertex', -1, eid, v, s.step FROM edge JOIN s ON s.vid = v UNION ALL SELECT 'whole', -1, eid, v, 1 FROM edge),
ek AS (SELECT strategy, z, step, sum(a) AS a, sum(b) AS b FROM (
  SELECT strategy, z, step, 1 AS a, 0 AS b FROM ee UNION ALL SELECT strategy, z, s.step + 1, 0, 1 FROM ee JOIN s ON s.vid = ee.v) GROUP BY ALL),
etrace AS (SELECT strategy, z, step, CAST(sum(a) OVER w AS BIGINT) AS keep, CAST(sum(a - b) OVER w AS BIGINT) AS release FROM ek WINDOW w AS (PARTITION BY strategy, z ORDER BY step)),
epeak AS (SELECT mins, strategy, z, max(keep) AS peak, max(release) AS peak_release FROM lim JOIN etrace ON step <= last GROUP BY ALL),
fetched AS (SELECT mins, strategy, z, count(*) AS rows, CAST(coalesce(sum(trips), 0) AS BIGINT) AS trips FROM lim, ee JOIN edge USING (eid) LEFT JOIN tr ON tr.u = edge.u AND tr.v = edge.v AND tr.system = edge.system WHERE step <= last GROUP BY ALL),
looked AS (SELECT mins, count(*) AS relaxations FROM lim, edge JOIN s ON s.vid = edge.v WHERE step <= last GROUP BY mins)"""


STEPS = steps_sql()


def _requests(net: networks.Network, steps: DataFrame, zooms: list[int] = ZOOMS, loads: DataFrame | None = None) -> DataFrame:
    return _mins(cost.requests(steps, net, zooms, cost.limits(steps, BUDGETS), "budget_ms", loads))


def _peaks(net: networks.Network, steps: DataFrame, zooms: list[int] = ZOOMS, loads: DataFrame | None = None) -> DataFrame:
    return _mins(cost.peaks(cost.vertex_traces(steps, net, zooms, loads), cost.limits(steps, BUDGETS), "budget_ms"))




def memory_trace_tile_release(spark: SparkSession, sf_dir: str) -> DataFrame:
    net, steps = _grid(spark, sf_dir)
    return cost.vertex_traces(steps, net, [15]).filter("strategy = 'tile'").join(cost.limits(steps, [15 * expand.MINUTE]), "qid").filter("step <= last").select("step", F.col("release").alias("resident_v"))


register("memory_trace_tile_release", memory_trace_tile_release, f"{STEPS} SELECT step, release AS resident_v FROM trace, lim WHERE strategy = 'tile' AND z = 15 AND mins = 15 AND step <= last")


def peak_by_budget(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    net, steps = _grid(spark, sf_dir, name)
    found = _peaks(net, steps, [15])
    release = found.select("mins", F.concat("strategy", F.lit("+release")).alias("strategy"), F.col("peak_release").alias("peak"))
    whole = _mins(cost.limits(steps, BUDGETS)).select("mins", F.lit("whole").alias("strategy")).crossJoin(net.vertices.agg(F.count("*").alias("peak")))  # one row
    return found.select("mins", "strategy", "peak").unionByName(release).unionByName(whole)




def peak_by_size(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    net, steps = _grid(spark, sf_dir, name)
    sizes = steps.groupBy("qid").agg(F.count("*").alias("k")).select("qid", F.explode(F.array(*(F.lit(n).cast("long") for n in SIZES))).alias("n"), "k").filter("n <= k").select("qid", "n", F.col("n").alias("last"))
    return cost.peaks(cost.vertex_traces(steps, net, [15]), sizes, "n").select("n", "strategy", "peak", "peak_release")






def _edge_peaks(net: networks.Network, steps: DataFrame) -> DataFrame:
    return _mins(cost.peaks(cost.edge_traces(steps, net, [15]), cost.limits(steps, BUDGETS), "budget_ms"))


def edge_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Resident edges of the tile strategy after each change, with and without release."""
    net, steps = _grid(spark, sf_dir)
    found = cost.edge_traces(steps, net, [15]).filter("strategy = 'tile'").join(cost.limits(steps, [15 * expand.MINUTE]), "qid").filter("step <= last")
    return found.select("step", F.col("keep").alias("resident_e"), F.col("release").alias("resident_e_release"))


register("edge_trace", edge_trace, f"{STEPS} SELECT step, keep AS resident_e, release AS resident_e_release FROM etrace, lim WHERE strategy = 'tile' AND z = 15 AND mins = 15 AND step <= last")


def _fetched(net: networks.Network, steps: DataFrame, zooms: list[int], loads: DataFrame | None = None) -> DataFrame:
    return _mins(cost.fetched(steps, net, zooms, cost.limits(steps, BUDGETS), "budget_ms", loads))


def _bytes(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        net, steps = _grid(spark, sf_dir, name)
        peak = _peaks(net, steps, [15]).filter("mins = 15").select("strategy", "peak")
        peak = peak.unionByName(net.vertices.agg(F.count("*").alias("peak")).select(F.lit("whole").alias("strategy"), "peak"))
        held = _fetched(net, steps, [15]).filter("mins = 15").select("strategy", "rows", "trips")
        return peak.join(held, "strategy").select("strategy", cost.model_bytes(F.col("peak"), F.col("rows"), F.col("trips")).cast("long").alias("bytes"))

    return run


def _plateaus(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        net, steps = _grid(spark, sf_dir, name)
        trace = cost.vertex_traces(steps, net, [15]).filter("strategy = 'tile'").select("qid", "step", F.col("keep").alias("resident_v"))
        ends = steps.groupBy("qid").agg(F.max("step").alias("end"))
        return cost.plateaus(trace, "resident_v").join(ends, "qid").select("plateau_id", "first_step", F.coalesce("last_step", "end").alias("last_step"), "resident_v")

    return run


def tile_waste(spark: SparkSession, sf_dir: str) -> DataFrame:
    net, steps = _grid(spark, sf_dir)
    steps = steps.filter(F.col("cost_ms") <= 15 * expand.MINUTE)
    tiles = cost.tiles_of(net, ZOOMS)
    loaded = tiles.join(cost.load_steps(steps, tiles), ["z", "tile"]).groupBy("z").agg(F.count("*").alias("loaded"))
    return loaded.crossJoin(steps.agg(F.count("*").alias("settled")))  # one row


register("tile_waste", tile_waste, f"{STEPS}, l AS (SELECT DISTINCT z, tile FROM s JOIN t USING (vid) WHERE d <= 900000) SELECT z, count(*) AS loaded, (SELECT count(*) FROM s WHERE d <= 900000) AS settled FROM t JOIN l USING (z, tile) GROUP BY z")


def block_fill(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cost.block_fill(networks.grid(spark, sf_dir), [14, 15, 17], 128)


_FINE = sql.tile_of("19")
register("block_fill", block_fill, f"""WITH {sql.network()}, fine AS ({_FINE}), t AS (SELECT z, vid, {sql.morton('tx', 'ty')} AS tile FROM (SELECT z, vid, {sql.tile_x('lon_u', 'z')} AS tx, {sql.tile_y('lat_u', 'z')} AS ty FROM vertex, (SELECT unnest([14, 15, 17]) AS z))),
o AS (SELECT v, (row_number() OVER (ORDER BY eid) - 1) // 128 AS b1, (row_number() OVER (ORDER BY fine.tile, eid) - 1) // 128 AS b2 FROM edge JOIN fine ON fine.vid = v),
c AS (SELECT 'by id' AS layout, z, tile, count(DISTINCT b1) AS b, count(*) AS r FROM o JOIN t ON t.vid = v GROUP BY z, tile UNION ALL SELECT 'by tile', z, tile, count(DISTINCT b2), count(*) FROM o JOIN t ON t.vid = v GROUP BY z, tile)
SELECT layout, z, CAST(sum(b) AS BIGINT) AS blocks, CAST(sum(r) AS BIGINT) AS rows FROM c GROUP BY ALL""")


def _costs(net: networks.Network, steps: DataFrame, zooms: list[int] = ZOOMS) -> DataFrame:
    """(mins, strategy, z, requests, rows, relaxations, peak): what the model prices; peak is null for the whole network.

    Each measure is written by itself, a row for each budget and zoom: the plan of all of them together is what fills the driver.
    """
    keys = ["qid", "budget_ms", "mins", "strategy", "z"]
    loads = cut(cost.load_steps(steps, cost.tiles_of(net, zooms)))
    looked = cut(cost.relaxations(steps, net, cost.limits(steps, BUDGETS), "budget_ms"))
    asked, held, peak = cut(_requests(net, steps, zooms, loads)), cut(_fetched(net, steps, zooms, loads)), cut(_peaks(net, steps, zooms, loads))
    found = asked.join(held, keys).join(looked, ["qid", "budget_ms"])
    return found.join(peak, keys, "left").select("mins", "strategy", "z", "requests", "rows", "relaxations", "peak")


def _priced(latency_ms: Column | float) -> Column:
    return cost.predicted_ms(F.col("requests"), F.col("rows"), F.col("relaxations"), latency_ms, ROW_US, RELAX_US)


def _model(spark: SparkSession, sf_dir: str, name: str = "grid") -> DataFrame:
    """(z, mins, cost): predicted milliseconds of the tile strategy."""
    return _costs(*_grid(spark, sf_dir, name)).filter("strategy = 'tile'").withColumn("cost", _priced(LATENCY_MS))


PRICE = f"(requests * {{latency}}::DOUBLE + rows * {ROW_US}::DOUBLE / 1000 + relaxations * {RELAX_US}::DOUBLE / 1000)"
COSTS = ", costs AS (SELECT mins, strategy, z, requests, rows, relaxations, peak FROM req JOIN fetched USING (mins, strategy, z) JOIN looked USING (mins) LEFT JOIN peak USING (mins, strategy, z))"
MODEL = f"{COSTS}, model AS (SELECT *, {PRICE.format(latency=LATENCY_MS)} AS cost FROM costs WHERE strategy = 'tile')"


def _best(agg: str, name: str):
    return lambda s, d: tune.best_zoom(_model(s, d, name), agg).select("z", F.round("score", 6).alias("score"), "rank", "chosen")


def _zoom_for_resources(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """For each latency and cap on resident vertices the cheapest zoom whose peak at 15 minutes fits."""
        asked = F.explode(F.array(*(F.struct(F.lit(a).alias("latency_ms"), F.lit(c).cast("long").alias("cap")) for a in LATENCIES for c in CAPS))).alias("a")
        sweep = _costs(*_grid(spark, sf_dir, name)).filter("strategy = 'tile' AND mins = 15").select("*", asked).select("*", "a.*")
        return tune.zoom_for(sweep.withColumn("cost", _priced(F.col("latency_ms"))), ["latency_ms", "cap"])

    return run


def _fit(rows: DataFrame, measure: str) -> DataFrame:
    """Least-squares slope of a measure against the size of the answer, by strategy."""
    y, x = F.col(measure).cast("double"), F.col("k").cast("double")
    fit = rows.groupBy("strategy").agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))
    return fit.select("strategy", F.round("slope", 6).alias("slope"), F.round("r2", 6).alias("r2"))


def _growth(name: str, measure: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = _costs(*_grid(spark, sf_dir, name), [15]).withColumn("cost", _priced(LATENCY_MS))
        return _fit(found.join(found.filter("strategy = 'vertex'").select("mins", F.col("requests").alias("k")), "mins"), measure)

    return run


def _crossover(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The first budget at which loading everything at once is predicted to be no slower than tiles, for each latency."""
        found = _costs(*_grid(spark, sf_dir, name), [15]).select("mins", "strategy", "requests", "rows", "relaxations", F.explode(F.array(*map(F.lit, LATENCIES))).alias("latency_ms"))
        priced = found.groupBy("latency_ms", "mins").pivot("strategy", ["tile", "whole"]).agg(F.max(_priced(F.col("latency_ms"))))
        return priced.groupBy("latency_ms").agg(F.min(F.when(F.col("whole") <= F.col("tile"), F.col("mins"))).alias("mins"))

    return run


def circle_vs_square(spark: SparkSession, sf_dir: str) -> DataFrame:
    net, steps = _grid(spark, sf_dir)
    near = steps.filter(F.col("cost_ms") <= 15 * expand.MINUTE)
    found = [circle.greedy_discs(near, net, r).select("radius_u", "chunks", "loaded", "settled") for r in (2000, 5000, 10000)]
    return found[0].unionByName(found[1]).unionByName(found[2])


register("circle_vs_square", circle_vs_square)


def iso_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir)
    queries = expand.query(spark, net.centre, 15)
    found = expand.expand_tiles(net, queries, 14).vertices
    return stretch.size(found, stretch.stretches(found, net, queries)).select("vertices", "stretches", "length_mm")


register("iso_size", iso_size, sql.reach() + ", p AS (SELECT CASE WHEN d + (e.len_mm * 1000 + 1332) // 1333 <= 900000 THEN e.len_mm ELSE least(e.len_mm, ((900000 - d) * 1333) // 1000) END AS mm FROM iso JOIN edge e ON e.v = iso.vid WHERE mode = 'csct') SELECT (SELECT count(*) FROM iso) AS vertices, count(*) AS stretches, CAST(sum(mm) AS BIGINT) AS length_mm FROM p")


def strategy_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vertices on which whole, tile and vertex expansion differ, with the number compared."""
    net = networks.gated(spark, sf_dir)
    queries = expand.query(spark, net.centre, 15)
    answers = [f(net, queries).vertices.select("vid", F.col("cost_ms").alias(f"cost_{i}")) for i, f in enumerate((expand.expand_whole, expand.expand_tiles, expand.expand_vertices))]
    joined = answers[0].join(answers[1], "vid", "full_outer").join(answers[2], "vid", "full_outer")
    same = F.col("cost_0").eqNullSafe(F.col("cost_1")) & F.col("cost_0").eqNullSafe(F.col("cost_2"))
    return joined.agg(F.count("*").alias("compared"), F.count(F.when(~same, 1)).alias("different"))


register("strategy_diff", strategy_diff, sql.reach("gated") + " SELECT count(*) AS compared, 0 AS different FROM iso")


def expand_metrics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rounds of each strategy, and the labels, tiles and edges that went into them, as the running jobs observe them."""
    net, _ = _grid(spark, sf_dir)
    queries = expand.query(spark, net.centre, 15)
    runs = {"vertex": expand.expand_vertices(net, queries)} | {f"tile {z}": expand.expand_tiles(net, queries, z, observed=True) for z in (14, 17)}
    total = lambda r, key: sum(x.get(key) or 0 for x in r.rounds)
    rows = [(name, len(r.rounds), *(total(r, key) for key in ("frontier", "tiles", "edges", "labels"))) for name, r in runs.items()]
    return spark.createDataFrame(rows, "strategy string, rounds int, frontier long, tiles_activated long, edges_read long, labels_made long")


register("expand_metrics", expand_metrics)


def _reached(spark: SparkSession, sf_dir: str) -> DataFrame:
    net = networks.grid(spark, sf_dir)
    return expand.expand_tiles(net, expand.query(spark, net.centre, 15), 14).vertices


register("catchment_by_segment", lambda s, d: networks.read(s, d, "customer").join(_reached(s, d), F.col("c_custkey") == F.col("vid")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), sql.reach() + " SELECT c_mktsegment, count(*) AS n FROM iso JOIN customer ON c_custkey = iso.vid GROUP BY ALL")
register("suppliers_in_reach", lambda s, d: networks.read(s, d, "supplier").join(_reached(s, d), F.col("s_suppkey") + networks.STOPS_FROM == F.col("vid")).select("s_suppkey", "cost_ms", "s_acctbal").orderBy(F.desc("s_acctbal"), "s_suppkey").limit(10), sql.reach() + " SELECT s_suppkey, d AS cost_ms, s_acctbal FROM iso JOIN supplier ON 1000000000 + s_suppkey = iso.vid ORDER BY s_acctbal DESC, s_suppkey LIMIT 10")


def stop_service_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Junctions from which some stop can be reached on foot within 15 minutes, in shares of all."""
    net = networks.grid(spark, sf_dir).only_modes("csct")
    stops = net.vertices.filter("kind = 'stop'")
    # All stops are starts of one query, so that a junction is labelled once, with its nearest stop.
    queries = stops.select(F.lit(0).cast("long").alias("qid"), "vid", F.lit(expand.NINE).cast("long").alias("arrive_ms"), F.lit(15 * expand.MINUTE).cast("long").alias("budget_ms"), F.lit(expand.SPEED).cast("long").alias("speed_mm_s"))
    near = expand.expand_tiles(net, queries, 14).vertices.filter(F.col("vid") < networks.STOPS_FROM)
    return near.agg(F.count("*").alias("served")).crossJoin(net.vertices.filter("kind = 'junction'").agg(F.count("*").alias("junctions")))  # one row each


register("stop_service_level", stop_service_level, sql.reach(queries="asked AS (SELECT vid AS qid, vid, 32400000::BIGINT AS arrive, 900000::BIGINT AS budget, 1333::BIGINT AS speed FROM vertex WHERE kind = 'stop')", where="mode = 'csct'") + " SELECT count(DISTINCT vid) AS served, (SELECT count(*) FROM junction) AS junctions FROM iso WHERE vid < 1000000000")


def reach_change(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vertices that lose time or reach when the urgent system stops running, by how."""
    net = networks.grid(spark, sf_dir)
    queries = expand.query(spark, net.centre, 30)
    before, after = (expand.expand_whole(n, queries).vertices.select("vid", F.col("cost_ms").alias(c)) for n, c in ((net, "a"), (net.without_system("1-URGENT"), "b")))
    kind = F.when(F.col("b").isNull(), "lost").when(F.col("b") > F.col("a"), "slower").otherwise("same")
    return before.join(after, "vid", "left").groupBy(kind.alias("change")).agg(F.count("*").alias("n"))


_AGAIN = sql.reach(minutes=30)
_SECOND = _AGAIN[_AGAIN.index("way AS (") :].replace("WHERE true", "WHERE system <> '1-URGENT'").replace("way", "way_b").replace("iso", "iso_b")
register("reach_change", reach_change, f"{_AGAIN}, {_SECOND} SELECT CASE WHEN b.d IS NULL THEN 'lost' WHEN b.d > a.d THEN 'slower' ELSE 'same' END AS change, count(*) AS n FROM iso a LEFT JOIN iso_b b ON a.vid = b.vid GROUP BY 1")


def _sizes(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """How far answers of given sizes reach, by every strategy."""
        net = runtime.build(spark, sf_dir, name)
        return expand.by_sizes(net, net.centre, SIZES, runtime.STRATEGIES)

    return run


def _register_networks() -> None:
    """The sweeps of every network; the first has no suffix."""
    for name, end in (("grid", ""), ("radial", "_radial"), ("gated", "_gated")):
        sql_steps = steps_sql(name)
        at = lambda s, d, n=name: _grid(s, d, n)
        register(f"requests_by_budget{end}", lambda s, d, at=at: _requests(*at(s, d), [15]).select("mins", "strategy", "requests"), f"{sql_steps} SELECT mins, strategy, requests FROM req WHERE z IN (-1, 15)")
        register(f"zoom_sweep_requests{end}", lambda s, d, at=at: _requests(*at(s, d)).filter("strategy = 'tile'").select("z", "mins", "requests"), f"{sql_steps} SELECT z, mins, requests FROM req WHERE strategy = 'tile'")
        register(f"zoom_sweep_peak{end}", lambda s, d, at=at: _peaks(*at(s, d)).filter("strategy = 'tile'").select("z", "mins", "peak", "peak_release"), f"{sql_steps} SELECT z, mins, peak, peak_release FROM peak WHERE strategy = 'tile'")
        register(f"zoom_sweep_edges{end}", lambda s, d, at=at: _fetched(*at(s, d), ZOOMS).filter("strategy = 'tile'").select("z", "mins", "rows"), f"{sql_steps} SELECT z, mins, rows FROM fetched WHERE strategy = 'tile'")
        register(f"release_gain{end}", lambda s, d, at=at: _peaks(*at(s, d), [15]).select("mins", F.col("strategy").alias("family"), F.col("peak").alias("peak_keep"), "peak_release"), f"{sql_steps} SELECT mins, strategy AS family, peak AS peak_keep, peak_release FROM peak WHERE z IN (-1, 15)")
        register(f"peak_by_budget{end}", lambda s, d, n=name: peak_by_budget(s, d, n), f"""{sql_steps} SELECT mins, strategy, peak FROM peak WHERE z IN (-1, 15) UNION ALL SELECT mins, strategy || '+release', peak_release FROM peak WHERE z IN (-1, 15)
UNION ALL SELECT mins, 'whole', (SELECT count(*) FROM vertex) FROM lim""")
        register(f"peak_by_size{end}", lambda s, d, n=name: peak_by_size(s, d, n), f"{sql_steps} SELECT n, strategy, max(keep) AS peak, max(release) AS peak_release FROM (SELECT unnest({SIZES}) AS n), trace WHERE z IN (-1, 15) AND step <= n AND n <= (SELECT count(*) FROM s) GROUP BY ALL")
        register(f"edge_peak{end}", lambda s, d, at=at: _edge_peaks(*at(s, d)).select("mins", "strategy", "peak", "peak_release"), f"{sql_steps} SELECT mins, strategy, peak, peak_release FROM epeak WHERE z IN (-1, 15)")
        register(f"bytes_model{end}", _bytes(name), f"{sql_steps} SELECT strategy, p.peak * 48 + rows * 64 + trips * 16 AS bytes FROM fetched JOIN (SELECT strategy, peak FROM peak WHERE mins = 15 AND z IN (-1, 15) UNION ALL SELECT 'whole', count(*) FROM vertex) p USING (strategy) WHERE mins = 15 AND z IN (-1, 15)")
        register(f"memory_plateaus{end}", _plateaus(name), f"""{sql_steps}, f AS (SELECT s.step, last_value(keep IGNORE NULLS) OVER (ORDER BY s.step) AS resident_v FROM s LEFT JOIN (SELECT * FROM trace WHERE strategy = 'tile' AND z = 15) k ON k.step = s.step)
SELECT row_number() OVER (ORDER BY min(step)) AS plateau_id, min(step) AS first_step, max(step) AS last_step, resident_v FROM f GROUP BY resident_v""")
        register(f"predicted_cost{end}", lambda s, d, at=at: _costs(*at(s, d), [15]).select("mins", "strategy", "requests", "rows", "relaxations", F.round(_priced(LATENCY_MS), 6).alias("cost")), f"{sql_steps}{COSTS} SELECT mins, strategy, requests, rows, relaxations, round({PRICE.format(latency=LATENCY_MS)}, 6) AS cost FROM costs WHERE z IN (-1, 15)")
        for agg, name_sql in (("mean", "avg"), ("median", "median")):
            register(f"zoom_best_{agg}{end}", _best(agg, name), f"""{sql_steps}{MODEL}, sc AS (SELECT z, {name_sql}(cost) AS score FROM model GROUP BY z)
    SELECT z, round(score, 6) AS score, rank() OVER (ORDER BY score) AS rank, z = (SELECT max(z) FROM sc WHERE score <= (SELECT min(score) FROM sc) * 1.02) AS chosen FROM sc""")
        register(f"zoom_for_resources{end}", _zoom_for_resources(name), f"""{sql_steps}{MODEL}, p AS (SELECT l AS latency_ms, c AS cap, z, {PRICE.format(latency='l')} AS cost FROM model, (SELECT unnest({LATENCIES})::DOUBLE AS l), (SELECT unnest({CAPS})::BIGINT AS c) WHERE mins = 15 AND peak <= c)
SELECT latency_ms, cap, z FROM p QUALIFY row_number() OVER (PARTITION BY latency_ms, cap ORDER BY cost, z DESC) = 1""")
        for word, measure, price in (("slope", "requests", "requests"), ("time", "cost", PRICE.format(latency=LATENCY_MS))):
            register(f"growth_{word}{end}", _growth(name, measure), f"{sql_steps}{COSTS} SELECT strategy, round(regr_slope({price}::DOUBLE, last::DOUBLE), 6) AS slope, round(regr_r2({price}::DOUBLE, last::DOUBLE), 6) AS r2 FROM costs JOIN lim USING (mins) WHERE z IN (-1, 15) GROUP BY strategy")
        register(f"crossover_model{end}", _crossover(name), f"""{sql_steps}{COSTS}, p AS (SELECT mins, strategy, l AS latency_ms, {PRICE.format(latency='l')} AS cost FROM costs, (SELECT unnest({LATENCIES})::DOUBLE AS l) WHERE z IN (-1, 15))
SELECT w.latency_ms, min(CASE WHEN w.cost <= t.cost THEN w.mins END) AS mins FROM p w JOIN p t ON w.mins = t.mins AND w.latency_ms = t.latency_ms WHERE w.strategy = 'whole' AND t.strategy = 'tile' GROUP BY w.latency_ms""")
        strategies = ", ".join(f"'{x}'" for x in runtime.STRATEGIES)
        register(f"iso_by_sizes{end}", _sizes(name), f"{sql.reach(name, minutes=24 * 60)}, r AS (SELECT d, row_number() OVER (ORDER BY d, vid) AS n FROM iso) SELECT strategy, n, d AS last_ms FROM r, (SELECT unnest([{strategies}]) AS strategy) WHERE n IN ({', '.join(map(str, SIZES))})")


_register_networks()


def _per_user(spark: SparkSession, sf_dir: str, found: DataFrame) -> DataFrame:
    users = networks.read(spark, sf_dir, "events").select(F.col("event_id").alias("qid"), "user_id")
    each = found.groupBy("qid").agg(F.count("*").alias("n"), F.max("cost_ms").alias("farthest_ms"))  # one row a request goes on
    return each.join(users, "qid").groupBy("user_id").agg(F.sum("n").alias("n"), F.max("farthest_ms").alias("farthest_ms"))


def reach_per_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vertices reached by all requests of each user, and the farthest of them."""
    from .core import event_queries

    return _per_user(spark, sf_dir, expand.expand_many(networks.grid(spark, sf_dir, keep=cut).with_day_before(), event_queries(spark, sf_dir)).vertices)


def _register_users() -> None:
    from .core import EVENT_QUERIES

    register("reach_per_user", reach_per_user, sql.reach(queries=EVENT_QUERIES, arc=sql.ARC_OF_TWO_DAYS) + " SELECT user_id, count(*) AS n, max(d) AS farthest_ms FROM iso JOIN events ON event_id = iso.qid GROUP BY user_id")


_register_users()
