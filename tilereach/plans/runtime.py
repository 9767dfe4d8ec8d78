"""Medians of repeated runs, and the experiments that compare strategies by the clock."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lineage import cut
from ..operators import expand
from ..sources.networks import NETWORKS, Network

REPEATS = 25
STRATEGIES: dict[str, Callable[[Network, DataFrame], expand.Reach]] = {
    "whole": expand.expand_whole,
    "vertex": expand.expand_vertices,
    "vertex+release": lambda n, q: expand.expand_vertices(n, q, release=True),
    "tile": expand.expand_tiles,
    "tile+release": lambda n, q: expand.expand_tiles(n, q, release=True),
}


def median_runtime(run: Callable[[], DataFrame], repeats: int = REPEATS, clock: Callable[[], float] = time.perf_counter) -> float:
    """Median seconds of ``repeats`` runs to the end, after one that warms up."""
    seconds = []
    for _ in range(repeats + 1):
        began = clock()
        run().write.format("noop").mode("overwrite").save()
        seconds.append(clock() - began)
    return median(seconds[1:])


def loaded(net: Network) -> Network:
    """The same network, written once, so that runs time the expansion and not the building of the network."""
    return replace(net, vertices=cut(net.vertices), edges=cut(net.edges), schedule=cut(net.schedule))


def build(spark: SparkSession, sf_dir: str, name: str) -> Network:
    """A network, written; the edges are made from the written schedule."""
    net = NETWORKS[name](spark, sf_dir, keep=cut)
    return replace(net, vertices=cut(net.vertices), edges=cut(net.edges))


def by_budget(spark: SparkSession, net: Network, minutes: list[int], repeats: int = REPEATS, names: tuple[str, ...] = tuple(STRATEGIES)) -> DataFrame:
    """(strategy, mins, seconds, rounds): runtime of each strategy as the budget grows."""
    rows = []
    for m in minutes:
        queries = expand.query(spark, net.centre, m)
        for name in names:
            rounds = len(STRATEGIES[name](net, queries).rounds)
            rows.append((name, m, median_runtime(lambda name=name, q=queries: STRATEGIES[name](net, q).vertices, repeats), rounds))
    return spark.createDataFrame(rows, "strategy string, mins int, seconds double, rounds int")


def by_zoom(spark: SparkSession, net: Network, zooms: list[int], minutes: list[int], repeats: int = REPEATS) -> DataFrame:
    """(z, mins, cost): seconds of tile expansion, the sweep that ``tune.best_zoom`` reads."""
    rows = []
    for m in minutes:
        queries = expand.query(spark, net.centre, m)
        rows += [(z, m, median_runtime(lambda z=z, q=queries: expand.expand_tiles(net, q, z).vertices, repeats)) for z in zooms]
    return spark.createDataFrame(rows, "z int, mins int, cost double")


def by_size(spark: SparkSession, net: Network, sizes: list[int], repeats: int = REPEATS, names: tuple[str, ...] = tuple(STRATEGIES)) -> DataFrame:
    """(strategy, n, seconds): runtime of each strategy with the budget that just reaches ``n`` vertices."""
    costs = {r["n"]: r["last_ms"] for r in expand.by_sizes(net, net.centre, sizes, {"whole": expand.expand_whole}).collect()}  # a row for each size
    rows = []
    for n, last_ms in sorted(costs.items()):
        queries = expand.query(spark, net.centre, last_ms / expand.MINUTE)
        rows += [(name, n, median_runtime(lambda name=name, q=queries: STRATEGIES[name](net, q).vertices, repeats)) for name in names]
    return spark.createDataFrame(rows, "strategy string, n bigint, seconds double")


def slopes(times: DataFrame) -> DataFrame:
    """(strategy, ms_per_vertex, r2): the straight line through runtimes against sizes."""
    y, x = F.col("seconds") * 1000, F.col("n").cast("double")
    return times.groupBy("strategy").agg(F.regr_slope(y, x).alias("ms_per_vertex"), F.regr_r2(y, x).alias("r2"))


def release_effect(times: DataFrame) -> DataFrame:
    """(family, mins, share): how much longer a run with release takes."""
    kept, freed = times.filter("NOT endswith(strategy, '+release')"), times.filter("endswith(strategy, '+release')").withColumn("strategy", F.regexp_replace("strategy", r"\+release$", ""))
    both = kept.select("strategy", "mins", "seconds").join(freed.select("strategy", "mins", F.col("seconds").alias("freed")), ["strategy", "mins"])
    return both.select(F.col("strategy").alias("family"), "mins", (F.col("freed") / F.col("seconds") - 1).alias("share"))


def crossover(times: DataFrame, one: str = "whole", other: str = "tile") -> int | None:
    """The first budget at which ``one`` is no slower than ``other``; reads a few rows of measured times."""
    seconds = {(r["strategy"], r["mins"]): r["seconds"] for r in times.collect()}
    faster = [m for s, m in seconds if s == one and seconds[one, m] <= seconds.get((other, m), 0)]
    return min(faster, default=None)
