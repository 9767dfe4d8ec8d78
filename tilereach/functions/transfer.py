"""Time-dependent transfer over an edge, as a column and as a plain function.

x is the wanted arrival at the head in milliseconds of the day; what comes out is the
time between leaving the tail and x, null (or None) where the edge does not serve x.
The latest departure never falls as x grows, for any class of edge, so labels may be
settled in any order. Walks round up to whole milliseconds.
"""

from __future__ import annotations

from bisect import bisect_right

from pyspark.sql import Column
from pyspark.sql import functions as F

# The classes of edges, continuous or discrete in space and in time.
WALK, GATE, SHUTTLE, TRANSIT = "csct", "csdt", "dsct", "dsdt"
CONTINUOUS = (WALK, GATE)


def walk_ms(len_mm: Column, speed_mm_s: Column) -> Column:
    return F.ceil(len_mm * 1000 / speed_mm_s).cast("long")


def latest_departure(trips: Column, x: Column) -> Column:
    """From trips sorted by arrival, each with the best departure of all up to it."""
    return F.element_at(F.filter(trips, lambda t: t["arr"] <= x), -1)["best_dep"]


def gate_departure(opening: Column, walk: Column, x: Column) -> Column:
    """The latest departure such that the whole walk lies in one opening interval and ends by x."""
    usable = F.transform(F.filter(opening, lambda i: F.least(x, i["b"]) - walk >= i["a"]), lambda i: F.least(x, i["b"]) - walk)
    return F.array_max(usable)


def cost_expr(x: Column, speed_mm_s: Column) -> Column:
    """Transfer time of the edge in columns mode, len_mm, ride_ms, open, trips."""
    mode, walk = F.col("mode"), walk_ms(F.col("len_mm"), speed_mm_s)
    found = F.when(mode == WALK, walk).when(mode == SHUTTLE, F.col("ride_ms"))
    found = found.when(mode == TRANSIT, x - F.try_element_at(F.filter("trips", lambda t: t["arr"] <= x), F.lit(-1))["best_dep"])
    return found.when(mode == GATE, x - gate_departure(F.col("open"), walk, x))


def cost(mode: str, x: int, speed: int, len_mm: int | None, ride_ms: int | None, opening: list[tuple[int, int]], arrivals: list[int], departures: list[int]) -> int | None:
    """The same for one edge; arrivals in order, departures the best so far."""
    if mode == WALK:
        return -(-len_mm * 1000 // speed)
    if mode == SHUTTLE:
        return ride_ms
    if mode == TRANSIT:
        at = bisect_right(arrivals, x)
        return x - departures[at - 1] if at else None
    walk = -(-len_mm * 1000 // speed)
    usable = [min(x, b) - walk for a, b in opening if min(x, b) - walk >= a]
    return x - max(usable) if usable else None
