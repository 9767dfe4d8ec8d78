"""Choosing the zoom from a sweep of measures, and from latency and memory."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def best_zoom(sweep: DataFrame, agg: str = "mean", tolerance: float = 0.02) -> DataFrame:
    """(z, score, rank, chosen) of a sweep (z, mins, cost): the largest zoom within ``tolerance`` of the best.

    A larger zoom needs less memory, so near-ties go to it.
    """
    scores = sweep.groupBy("z").agg((F.avg("cost") if agg == "mean" else F.median("cost")).alias("score"))
    every = Window.partitionBy()  # one row for each zoom
    near = scores.withColumn("least", F.min("score").over(every)).withColumn("near", F.col("score") <= F.col("least") * (1 + tolerance))
    best = near.withColumn("best_z", F.max(F.when(F.col("near"), F.col("z"))).over(every))
    return best.select("z", "score", F.rank().over(Window.orderBy("score")).cast("long").alias("rank"), (F.col("z") == F.col("best_z")).alias("chosen"))


def zoom_for(sweep: DataFrame, by: list[str]) -> DataFrame:
    """(by, z): of the zooms whose peak fits the cap, the cheapest in a sweep (by, z, cost, peak, cap); the larger one on ties."""
    fits = sweep.filter(F.col("peak") <= F.col("cap"))
    return fits.groupBy(*by).agg(F.min(F.struct("cost", (-F.col("z")).alias("less"))).alias("m")).select(*by, (-F.col("m.less")).alias("z"))
