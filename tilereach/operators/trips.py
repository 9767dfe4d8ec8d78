"""Packed timetables: the trips of an edge by arrival, each with the best departure so far."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.networks import WORKING_DAYS, Network


def running_best(schedule: DataFrame, last_day: int = WORKING_DAYS) -> DataFrame:
    """(u, v, system, arr_s, best_dep_s) without trips that a later departure has overtaken."""
    one = schedule.filter(F.col("service_day") <= last_day).groupBy("u", "v", "system", "arr_s").agg(F.max("dep_s").alias("dep_s"))
    line = Window.partitionBy("u", "v", "system").orderBy("arr_s")
    best = one.withColumn("best_dep_s", F.max("dep_s").over(line.rowsBetween(Window.unboundedPreceding, 0)))
    return best.withColumn("before", F.lag("best_dep_s").over(line)).filter("before IS NULL OR best_dep_s > before").select("u", "v", "system", "arr_s", "best_dep_s")


def pack(schedule: DataFrame, last_day: int = WORKING_DAYS) -> DataFrame:
    """(u, v, system, trips) with trips array<struct<arr, best_dep>> in milliseconds, by arrival."""
    rows = running_best(schedule, last_day)
    return rows.groupBy("u", "v", "system").agg(F.array_sort(F.collect_list(F.struct((F.col("arr_s") * 1000).alias("arr"), (F.col("best_dep_s") * 1000).alias("best_dep")))).alias("trips"))


def packed_edges(net: Network, last_day: int = WORKING_DAYS) -> DataFrame:
    """The edges with their trips, null where an edge has no timetable that day."""
    return net.edges.join(pack(net.schedule, last_day), ["u", "v", "system"], "left")
