"""The five strategies: tile and vertex expansion, each with and without release, and the whole network.

All return the same answer, a row (qid, vid, cost_ms) for every vertex from which the
query vertex can be reached in time. Costs run backwards from the query vertex over
incoming edges. The transfer time never rewards a later arrival, so labels may be
improved in any order until none improves; a round of ours settles whole tiles where
the cost-ordered loop would settle one vertex, and a round costs about one shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import partial

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import address
from ..functions.transfer import cost_expr
from ..lineage import cut, shared_folder
from ..shipping import ship
from ..sources import layout
from ..sources.networks import Network
from . import kernel, waves
from .stretch import parts
from .trips import packed_edges

SPEED = 1333
NINE = 32_400_000
MINUTE = 60_000
ZOOM = 15
ASKED = ("arrive_ms", "budget_ms", "speed_mm_s")
#: Queries with better labels in one tile that share a task; a tile of more is dealt over several.
QUERIES_PER_TASK = 256
#: Edges of a network that is sent to executors whole, at some 30 bytes each.
MOST_EDGES = 5_000_000
#: Labels that are sent to every executor at most.
FEW_LABELS = 100_000
ARC = ("u", "v", "tile_u", "mode", "len_mm", "ride_ms", "open", "trips")


@dataclass(frozen=True)
class Reach:
    """vertices(qid, vid, cost_ms), what each round did, and the stretches (qid, eid, u, v, from_mm, to_mm) where a run gives them."""

    vertices: DataFrame
    rounds: list[dict] = field(default_factory=list)
    stretches: DataFrame | None = None


def query(spark: SparkSession, vid: int, minutes: float = 15, arrive_ms: int = NINE, speed_mm_s: int = SPEED, qid: int = 0) -> DataFrame:
    return spark.sql(f"SELECT CAST({qid} AS BIGINT) qid, CAST({vid} AS BIGINT) vid, CAST({arrive_ms} AS BIGINT) arrive_ms, CAST({round(minutes * MINUTE)} AS BIGINT) budget_ms, CAST({speed_mm_s} AS BIGINT) speed_mm_s")


def _seed(net: Network, queries: DataFrame) -> DataFrame:
    at = queries.filter("budget_ms >= 0").join(net.vertices.select("vid", "tile"), "vid")
    return at.select("qid", "vid", "tile", F.lit(0).cast("long").alias("cost_ms"), *ASKED, F.lit(True).alias("fresh"))


def _merge(labels: DataFrame, found: DataFrame) -> DataFrame:
    """The least cost of each label; fresh where one from another tile is the strict winner, or where it was fresh and still is the least."""
    old = labels.select("qid", "vid", "tile", *ASKED, F.when(~F.col("fresh"), F.col("cost_ms")).alias("own"), F.when(F.col("fresh"), F.col("cost_ms")).alias("other"))
    new = found.select("qid", "vid", "tile", *ASKED, F.when(~F.col("outside"), F.col("cost_ms")).alias("own"), F.when(F.col("outside"), F.col("cost_ms")).alias("other"))
    least = old.unionByName(new).groupBy("qid", "vid", "tile", *ASKED).agg(F.min("own").alias("own"), F.min("other").alias("other"))
    fresh = F.col("other").isNotNull() & (F.col("own").isNull() | (F.col("other") < F.col("own")))
    return least.select("qid", "vid", "tile", F.least("own", "other").alias("cost_ms"), *ASKED, fresh.alias("fresh"))


def _solve(labels: DataFrame, active: DataFrame, edges: DataFrame) -> DataFrame:
    """Labels that the edges into the active tiles (tile, queries) give; tiles of very many queries are dealt over several tasks."""
    salts = lambda c: F.ceil(F.col(c) / QUERIES_PER_TASK).cast("int")
    asked = active.toDF("tile", "askers")  # names of its own, as both sides of the cogroup come from one table
    own = labels.join(active, "tile").withColumn("salt", F.pmod(F.xxhash64("qid"), salts("queries")).cast("int")).groupBy("tile", "salt")
    arcs = edges.join(asked, "tile").withColumn("salt", F.explode(F.sequence(F.lit(0), salts("askers") - 1))).groupBy("tile", "salt")
    return own.cogroup(arcs).applyInArrow(kernel.GROUP_MAP, kernel.LABEL)


def _frontier(labels: DataFrame) -> DataFrame:
    """(tile, queries, frontier, least) of the tiles that got a better label from outside."""
    return labels.filter("fresh").groupBy("tile").agg(F.countDistinct("qid").alias("queries"), F.count("*").alias("frontier"), F.min("cost_ms").alias("least"))


def _rounds(labels: DataFrame, edges_into: Callable[[DataFrame, list[int] | None], DataFrame], choose: Callable[[DataFrame], DataFrame] | None, flush: Callable[[DataFrame], DataFrame] | None, observed: bool = False) -> tuple[DataFrame, list[dict]]:
    """Solves the tiles with fresh labels, all of them or those that ``choose`` picks, until none is left.

    With ``observed`` the rounds say how many edges were looked through and how many labels came of it.

    Up to ``layout.MOST_LITERALS`` tiles are known to the driver, so that reads can be pruned; more stay
    a table. Only labels of tiles that a round solves or writes to are merged.
    """
    spark = labels.sparkSession
    rounds: list[dict] = []
    while True:
        active = _frontier(labels)
        if choose is not None:
            active = choose(active)
        few = active.limit(layout.MOST_LITERALS + 1).collect()
        if not few:
            return labels, rounds
        if len(few) <= layout.MOST_LITERALS:
            tiles, frontier, count = [r["tile"] for r in few], sum(r["frontier"] for r in few), len(few)
            active = F.broadcast(spark.createDataFrame([(r["tile"], r["queries"]) for r in few], "tile bigint, queries bigint"))  # at most MOST_LITERALS rows
        else:
            active = cut(active)
            frontier, count = active.agg(F.sum("frontier"), F.count("*")).first()
            tiles, active = None, active.select("tile", "queries")
        edges, counts = edges_into(active, tiles), {}
        if observed:
            counts = {"edges": Observation(), "labels": Observation()}
            edges = edges.observe(counts["edges"], F.count("*").alias("n"))
        found = _solve(labels, active, edges)
        found = cut(found.observe(counts["labels"], F.count("*").alias("n")) if observed else found)
        own = labels.join(active, "tile", "left_semi").withColumn("fresh", F.lit(False))
        other = labels.join(active, "tile", "left_anti")
        # What is solved now is no longer fresh; fresh labels of tiles that wait stay so.
        hit = found.select("tile").distinct()
        merged = _merge(own.unionByName(other.join(hit, "tile", "left_semi")), found)
        labels = cut(other.join(hit, "tile", "left_anti").unionByName(merged.select(*labels.columns)))
        rounds.append({"frontier": frontier, "tiles": count, "active": tiles, **{name: own.get["n"] for name, own in counts.items()}})
        if flush is not None:
            labels = flush(labels)


def expand_tiles(net: Network, queries: DataFrame, zoom: int = ZOOM, release: bool = False, max_resident: int | None = None, observed: bool = False) -> Reach:
    """Tile expansion: each round solves the tiles that got a better label from outside.

    With ``release``, vertices that can never be asked for again leave the live labels
    for a written table after every round. ``max_resident`` raises the zoom until no
    tile holds more vertices.
    """
    spark = queries.sparkSession
    ship(spark)
    if max_resident is not None:
        zoom = zoom_for_cap(net, zoom, max_resident)
    tiled = net.tiled(zoom)
    edges = cut(packed_edges(tiled).select(F.col("tile_v").alias("tile"), *ARC).repartition("tile"))
    sink = shared_folder(spark, "released") if release else None
    flush = (lambda labels: _release(labels, edges, sink)) if release else None
    labels, rounds = _rounds(cut(_seed(tiled, queries)), lambda active, few: edges, None, flush, observed)
    vertices = labels.select("qid", "vid", "cost_ms")
    if sink and rounds:
        vertices = vertices.unionByName(spark.read.schema(vertices.schema).parquet(sink))
    return Reach(vertices, rounds)


def _release(labels: DataFrame, edges: DataFrame, sink: str) -> DataFrame:
    finished, live = split_finished(labels, edges)
    finished.write.mode("append").parquet(sink)
    return cut(live)


def expand_stored(store: layout.Store, queries: DataFrame, zoom: int = ZOOM, release: bool = False, max_resident: int | None = None) -> Reach:
    """Tile expansion on a written network: a round reads the tiles with a better label from outside, and nothing else.

    Prefixes prune directories and Morton keys row groups, so a small answer costs a small
    read whatever the network. Edges of a tile are dropped after the round that read them.
    With ``release`` finished vertices leave with the stretches of the edges into them, and only
    the band of labels that can still change is kept. ``max_resident`` bounds the vertices of
    the tiles that one round holds: the cheapest tiles go first, the others wait, at a zoom raised
    until the fullest tile of a round fits.
    """
    spark = queries.sparkSession
    ship(spark)
    if max_resident is not None:
        zoom = _zoom_for_rounds(spark, store, zoom, max_resident)
    at = store.vertices(spark).select("vid", address.parent_key(F.col("morton"), store.sort_zoom - zoom).alias("tile"))
    seed = queries.filter("budget_ms >= 0").join(at, "vid").select("qid", "vid", "tile", F.lit(0).cast("long").alias("cost_ms"), *ASKED, F.lit(True).alias("fresh"))
    read = lambda tiles, few=None: layout.edges_into(spark, store, tiles, zoom, few)
    sink = shared_folder(spark, "released") if release else None

    def within(active: DataFrame) -> DataFrame:
        held = layout.vertices_in(spark, store, active, zoom).groupBy("tile").agg(F.count("*").alias("n"))
        line = Window.orderBy("least", "tile").rowsBetween(Window.unboundedPreceding, 0)  # a row for each active tile
        return active.join(held, "tile").withColumn("filled", F.sum("n").over(line)).filter(F.col("filled") <= max_resident).drop("n", "filled")

    band = _Band(spark, store, zoom, queries, sink) if sink else None
    labels, rounds = _rounds(cut(seed), lambda active, few: read(active, few).select("tile", *ARC), within if max_resident is not None else None, band.flush if band else None)
    left = labels.select("qid", "vid", "cost_ms")
    found = parts(left, read(labels, layout.few_tiles(labels)), queries)
    if sink and rounds:
        left = left.unionByName(spark.read.schema(left.schema).parquet(f"{sink}/vertices"))
        found = found.unionByName(spark.read.schema(found.schema).parquet(f"{sink}/stretches"))
    return Reach(left, rounds, found)


class _Band:
    """What a run with release remembers: for vertices that are not finished, how many of their out-edges were looked at.

    A label below every fresh one of its query is final. The edges into a final vertex are looked
    at once, and a final vertex all of whose out-edges were looked at is finished: no later round
    can ask for it, so it leaves with the stretches of the edges into it.
    """

    def __init__(self, spark: SparkSession, store: layout.Store, zoom: int, queries: DataFrame, sink: str):
        self.spark, self.store, self.zoom, self.queries, self.sink = spark, store, zoom, queries, sink
        self.seen: DataFrame | None = None
        self.counted: DataFrame | None = None

    def flush(self, labels: DataFrame) -> DataFrame:
        least = labels.filter("fresh").groupBy("qid").agg(F.min("cost_ms").alias("least"))
        final = cut(labels.join(least, "qid", "left").filter("NOT fresh AND (least IS NULL OR cost_ms < least)").select("qid", "vid", "tile", "cost_ms"))
        new = final if self.counted is None else final.join(self.counted, ["qid", "vid"], "left_anti")
        few = layout.few_tiles(final)
        edges = layout.edges_into(self.spark, self.store, final, self.zoom, few)
        looked = edges.select("u", "v").join(new.select("qid", F.col("vid").alias("v")), "v").groupBy("qid", F.col("u").alias("vid")).agg(F.count("*").alias("n"))
        seen = looked if self.seen is None else self.seen.unionByName(looked).groupBy("qid", "vid").agg(F.sum("n").alias("n"))
        seen = cut(seen)
        degrees = layout.vertices_in(self.spark, self.store, final, self.zoom, few).select("vid", "out_degree")
        done = final.join(degrees, "vid").join(seen, ["qid", "vid"], "left").filter("coalesce(n, 0) = out_degree").select("qid", "vid", "cost_ms")
        done = cut(done)
        gone = done.select("qid", "vid")
        self.seen = cut(seen.join(gone, ["qid", "vid"], "left_anti"))
        self.counted = cut(final.select("qid", "vid").join(gone, ["qid", "vid"], "left_anti"))
        done.write.mode("append").parquet(f"{self.sink}/vertices")
        parts(done, edges, self.queries).write.mode("append").parquet(f"{self.sink}/stretches")
        return cut(labels.join(gone, ["qid", "vid"], "left_anti"))


def _zoom_for_rounds(spark: SparkSession, store: layout.Store, zoom: int, most: int) -> int:
    """The least zoom from ``zoom`` on whose fullest tile holds at most ``most`` vertices."""
    for z in range(zoom, store.sort_zoom + 1):
        fullest = store.vertices(spark).groupBy(address.parent_key(F.col("morton"), store.sort_zoom - z)).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        if fullest <= most:
            return z
    raise ValueError(f"no zoom up to {store.sort_zoom} keeps a tile to {most} vertices")


def _sent_if_few(labels: DataFrame, count: int) -> DataFrame:
    """Written labels, sent to the edges if they are few; Spark does not know how many they are and would sort all edges in every round."""
    return F.broadcast(labels) if count <= FEW_LABELS else labels


def split_finished(labels: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(finished, live): a label below every fresh one of its query is final; a final vertex whose out-edges all lead to final ones is finished.

    No later round can relax an out-edge of a finished vertex again, so it never returns.
    """
    least = labels.filter("fresh").groupBy("qid").agg(F.min("cost_ms").alias("least"))
    final = labels.join(least, "qid", "left").withColumn("final", ~F.col("fresh") & (F.col("least").isNull() | (F.col("cost_ms") < F.col("least"))))
    final = cut(final)
    ended = _sent_if_few(final.filter("final").select("qid", "vid"), final.count())
    heads = ended.withColumnRenamed("vid", "v")
    out = ended.withColumnRenamed("vid", "u").join(edges.select("u", "v"), "u")
    waiting = out.join(heads, ["qid", "v"], "left_anti").select("qid", F.col("u").alias("vid")).distinct()
    done = final.filter("final").join(waiting, ["qid", "vid"], "left_anti")
    finished = done.select("qid", "vid", "cost_ms")
    live = final.join(done.select("qid", "vid"), ["qid", "vid"], "left_anti").select(*labels.columns)
    return finished, live


def expand_vertices(net: Network, queries: DataFrame, release: bool = False) -> Reach:
    """One lookup for each expanded vertex, in rounds of hops: frontier, incoming edges, least cost, better ones go on.

    Expressions only. With ``release`` finished vertices leave after every round.
    """
    spark = queries.sparkSession
    edges = cut(packed_edges(net).select("u", "v", "mode", "len_mm", "ride_ms", "open", "trips"))
    seed = queries.filter("budget_ms >= 0").join(net.vertices.select("vid"), "vid", "left_semi")
    labels = cut(seed.select("qid", "vid", F.lit(0).cast("long").alias("tile"), F.lit(0).cast("long").alias("cost_ms"), *ASKED, F.lit(True).alias("fresh")))
    sink = shared_folder(spark, "released") if release else None
    rounds: list[dict] = []
    while count := labels.filter("fresh").count():
        rounds.append({"frontier": count})
        step = _sent_if_few(labels.filter("fresh"), count).withColumnRenamed("vid", "v").join(edges, "v").withColumn("step", cost_expr(F.col("arrive_ms") - F.col("cost_ms"), F.col("speed_mm_s")))
        found = step.withColumn("total", F.col("cost_ms") + F.col("step")).filter("total <= budget_ms").select("qid", F.col("u").alias("vid"), "tile", F.col("total").alias("cost_ms"), *ASKED, F.lit(True).alias("outside"))
        labels = cut(_merge(labels.withColumn("fresh", F.lit(False)), found))
        if sink:
            labels = _release(labels, edges, sink)
    vertices = labels.select("qid", "vid", "cost_ms")
    if sink and rounds:
        vertices = vertices.unionByName(spark.read.schema(vertices.schema).parquet(sink))
    return Reach(vertices, rounds)


def expand_whole(net: Network, queries: DataFrame, queries_per_task: int = 512) -> Reach:
    """The whole network in memory, sent once to each executor as arrays; no rounds, no pruning. Rows of one qid are starts of one query."""
    spark = queries.sparkSession
    ship(spark)
    seed = cut(queries.filter("budget_ms >= 0").join(net.vertices.select("vid"), "vid", "left_semi").select("qid", "vid", *ASKED))
    sent = spark.sparkContext.broadcast(waves.arrays(waves.coded(packed_edges(net)).toArrow()))
    count = seed.count()
    # Few queries are dealt over all cores, many in groups that are worth the start of a task.
    groups = max(1, -(-count // queries_per_task), min(-(-count // 16), 4 * spark.sparkContext.defaultParallelism))
    return Reach(seed.repartition(groups, "qid").mapInArrow(partial(waves.run, sent), waves.FOUND), [{"frontier": None}])


def expand_many(net: Network, queries: DataFrame, zoom: int = ZOOM) -> Reach:
    """Very many queries: on the whole network while that has at most ``MOST_EDGES`` edges, so that no label is written; by tiles beyond that."""
    net = replace(net, edges=cut(net.edges), schedule=cut(net.schedule))
    return expand_whole(net, queries) if net.edges.count() <= MOST_EDGES else expand_tiles(net, queries, zoom)


def until_size(net: Network, vid: int, size: int, minutes: float = 5, zoom: int = ZOOM) -> DataFrame:
    """(rank, vid, cost_ms) of the ``size`` nearest vertices: budgets grow until enough are reached."""
    spark, reached = net.vertices.sparkSession, -1
    while True:
        found = cut(expand_tiles(net, query(spark, vid, minutes), zoom).vertices)
        count = found.count()
        if count >= size or count == reached and minutes >= 12 * 60:
            break
        reached, minutes = count, min(4 * minutes, 24 * 60)
    nearest = found.orderBy("cost_ms", "vid").limit(size)
    order = F.row_number().over(Window.orderBy("cost_ms", "vid"))  # at most ``size`` rows
    return nearest.select(order.cast("long").alias("rank"), "vid", "cost_ms")


def by_sizes(net: Network, vid: int, sizes: list[int], strategies: dict[str, Callable[[Network, DataFrame], Reach]]) -> DataFrame:
    """(strategy, n, last_ms) of the answers of given sizes, by each strategy.

    The smaller ones are beginnings of the largest, so one run of each serves all, with the budget that just reaches that.
    """
    spark = net.vertices.sparkSession
    order = F.row_number().over(Window.orderBy("cost_ms", "vid")).cast("long")  # at most the largest size
    nearest = lambda found: found.orderBy("cost_ms", "vid").limit(max(sizes)).select("cost_ms", order.alias("n"))
    last = nearest(expand_whole(net, query(spark, vid, 24 * 60)).vertices).filter(F.col("n").isin(sizes)).agg(F.max("cost_ms")).first()[0]
    if last is None:
        return spark.createDataFrame([], "strategy string, n bigint, last_ms bigint")
    asked, every = query(spark, vid, last / MINUTE), None
    for name, strategy in strategies.items():
        one = nearest(strategy(net, asked).vertices).filter(F.col("n").isin(sizes)).select(F.lit(name).alias("strategy"), "n", F.col("cost_ms").alias("last_ms"))
        every = one if every is None else every.unionByName(one)
    return every


def zoom_for_cap(net: Network, zoom: int, most: int) -> int:
    """The least zoom from ``zoom`` on whose fullest tile holds at most ``most`` vertices."""
    from .load import occupied_tiles

    for z in range(zoom, 20):
        if (occupied_tiles(net, [z]).agg(F.max("vertices")).first()[0] or 0) <= most:
            return z
    raise ValueError(f"no zoom up to 19 keeps a tile to {most} vertices")
