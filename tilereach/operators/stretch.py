"""Parts of continuous edges that belong to the answer."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.transfer import CONTINUOUS, walk_ms
from ..sources.networks import Network


def stretches(vertices: DataFrame, net: Network, queries: DataFrame) -> DataFrame:
    """(qid, eid, u, v, from_mm, to_mm) of every walkable edge of a network into a reached vertex."""
    return parts(vertices, net.edges, queries)


def parts(vertices: DataFrame, edges: DataFrame, queries: DataFrame) -> DataFrame:
    """The same for edges from anywhere.

    The part starts where the cost is just the budget, at 0 if the whole edge fits. On a
    gated edge the walk ends when its gate closes, if that is before the wanted arrival,
    and cannot start before it opens; the interval that lets one walk from farthest counts.
    """
    asked = queries.select("qid", "arrive_ms", "budget_ms", "speed_mm_s")
    into = edges.filter(F.col("mode").isin(*CONTINUOUS)).join(vertices.withColumnRenamed("vid", "v"), "v").join(asked, "qid")
    left, x = F.col("budget_ms") - F.col("cost_ms"), F.col("arrive_ms") - F.col("cost_ms")
    gate = F.transform("open", lambda i: F.least(left - (x - F.least(x, i["b"])), F.least(x, i["b"]) - i["a"]))
    time = F.when(F.col("open").isNull(), left).otherwise(F.array_max(gate))
    walked = F.floor(time * F.col("speed_mm_s") / 1000).cast("long")
    start = F.when(walk_ms(F.col("len_mm"), F.col("speed_mm_s")) <= time, F.lit(0)).otherwise(F.greatest(F.lit(0), F.col("len_mm") - walked))
    return into.filter(time >= 0).select("qid", "eid", "u", "v", start.cast("long").alias("from_mm"), F.col("len_mm").alias("to_mm"))


def size(vertices: DataFrame, found: DataFrame) -> DataFrame:
    """(qid, vertices, stretches, length_mm)."""
    counted = vertices.groupBy("qid").agg(F.count("*").alias("vertices"))
    length = found.groupBy("qid").agg(F.count("*").alias("stretches"), F.sum(F.col("to_mm") - F.col("from_mm")).alias("length_mm"))
    return counted.join(length, "qid", "left").select("qid", "vertices", F.coalesce("stretches", F.lit(0)).alias("stretches"), F.coalesce("length_mm", F.lit(0)).alias("length_mm"))
