"""Many queries at once on a whole network, as arrays: cost bands in turn, all vertices of a band in one step.

A step takes the labels of the lowest ``BAND_MS`` of costs that wait, relaxes the edges into
their vertices together, and keeps the least cost of each label. What improves waits again, so the answer
is that of the cost-ordered loop whatever the band.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.transfer import GATE, SHUTTLE, TRANSIT, WALK

MODES = (WALK, GATE, SHUTTLE, TRANSIT)
#: About the time that a street takes, so that most labels are relaxed once.
BAND_MS = 45_000
#: Labels that a task holds at a time, nine bytes each: queries side by side times vertices.
LABELS = 1 << 23
#: Times lie within so many milliseconds of midnight in the sorted keys of trips.
SPAN = 1 << 35
FOUND = "qid bigint, vid bigint, cost_ms bigint"


@dataclass(frozen=True)
class Arrays:
    """Edges by head: those into vertex i are start[i] to start[i + 1]; low and high bound an edge's trips or openings."""

    ids: np.ndarray
    start: np.ndarray
    tail: np.ndarray
    mode: np.ndarray
    weight: np.ndarray
    low: np.ndarray
    high: np.ndarray
    arrivals: np.ndarray
    departures: np.ndarray
    opens: np.ndarray
    closes: np.ndarray


def coded(edges: DataFrame) -> DataFrame:
    """Packed edges in few bytes: the class as a number, lengths and rides in one column."""
    code = F.create_map(*(F.lit(x) for i, m in enumerate(MODES) for x in (m, i)))[F.col("mode")].cast("byte")
    return edges.select("u", "v", code.alias("mode"), F.coalesce("len_mm", "ride_ms", F.lit(0)).cast("long").alias("weight"), F.when(F.col("mode") == GATE, F.col("open")).alias("open"), F.when(F.col("mode") == TRANSIT, F.col("trips")).alias("trips"))


def _entries(column: pa.ChunkedArray, *names: str) -> list[np.ndarray]:
    """How many entries each row has, and the fields of all entries."""
    sizes = pc.fill_null(pc.list_value_length(column), 0).to_numpy().astype(np.int64)
    entries = column.combine_chunks().flatten() if sizes.sum() else None
    return [sizes, *(np.empty(0, np.int64) if entries is None else np.array(pc.struct_field(entries, n).to_numpy(zero_copy_only=False), np.int64) for n in names)]


def _narrow(values: np.ndarray) -> np.ndarray:
    return values.astype(np.int32) if len(values) == 0 or np.abs(values).max() < 1 << 31 else values


def arrays(edges: pa.Table) -> Arrays:
    """The arrays of coded edges; the table is let go before they are sorted."""
    u, v, mode, weight = (np.array(edges.column(c).to_numpy()) for c in ("u", "v", "mode", "weight"))
    trips, arrivals, departures = _entries(edges.column("trips"), "arr", "best_dep")
    spans, opens, closes = _entries(edges.column("open"), "a", "b")
    del edges
    pa.default_memory_pool().release_unused()
    sizes = trips + spans  # a row has one or the other
    low = np.where(spans > 0, np.cumsum(spans) - spans, np.cumsum(trips) - trips).astype(np.int32)
    high = low + sizes.astype(np.int32)
    del trips, spans, sizes
    ids = np.union1d(np.unique(u), np.unique(v))
    tail, head = (np.searchsorted(ids, x).astype(np.int32) for x in (u, v))
    del u, v
    order = np.argsort(head, kind="stable").astype(np.int32)
    start = np.zeros(len(ids) + 1, np.int32)
    np.cumsum(np.bincount(head, minlength=len(ids)), out=start[1:])
    del head
    return Arrays(ids, start, tail[order], mode[order], _narrow(weight)[order], low[order], high[order], arrivals, departures, opens, closes)


class Waves:
    """Labels of the queries of one batch after another; the space is made once."""

    def __init__(self, net: Arrays, side_by_side: int, kind: type = np.int32):
        self.net, self.n = net, len(net.ids)
        self.none = np.iinfo(kind).max
        self.cost = np.full(side_by_side * self.n, self.none, kind)
        self.waits = np.zeros(side_by_side * self.n, bool)
        self.nth = np.empty(side_by_side * self.n, np.int32)
        # One sorted array of all trips, by the place of an edge's first one and by arrival, in which they are sorted already.
        timed = np.flatnonzero((net.mode == MODES.index(TRANSIT)) & (net.high > net.low))
        timed = timed[np.argsort(net.low[timed])]
        self.keys = np.repeat(net.low[timed].astype(np.int64), net.high[timed] - net.low[timed]) * (2 * SPAN) + net.arrivals

    def solve(self, of: np.ndarray, at: np.ndarray, arrive: np.ndarray, budget: np.ndarray, speed: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(query, vertex, cost) from starts (of, at), queries and vertices by their place; the rest is by query."""
        net, cost, waits = self.net, self.cost, self.waits
        begin = np.unique(of * self.n + at)
        cost[begin], waits[begin] = 0, True
        reached, pending = [begin], begin
        while len(pending):
            costs = cost[pending]
            now = costs < costs.min() + BAND_MS
            active, pending = pending[now], pending[~now]
            waits[active] = False
            query, vertex = np.divmod(active, self.n)
            first = net.start[vertex].astype(np.int64)
            many = net.start[vertex + 1] - first
            total = int(many.sum())
            if not total:
                continue
            edge = np.arange(total) + np.repeat(first - (np.cumsum(many) - many), many)
            query, base = np.repeat(query, many), np.repeat(costs[now].astype(np.int64), many)
            ahead = self._ahead(edge, query, base, arrive, speed)
            key = query * self.n + net.tail[edge]
            better = (ahead <= budget[query]) & (ahead < cost[key])
            key, ahead = key[better], ahead[better]
            old = cost[key]
            np.minimum.at(cost, key, ahead.astype(cost.dtype))
            # Each label once, though several edges improve it.
            self.nth[key] = np.arange(len(key), dtype=np.int32)
            once = self.nth[key] == np.arange(len(key), dtype=np.int32)
            key, old = key[once], old[once]
            reached.append(key[old == self.none])
            more = key[~waits[key]]
            waits[more] = True
            pending = np.concatenate([pending, more])
        found = np.concatenate(reached)
        costs = cost[found].astype(np.int64)
        cost[found] = self.none
        return found // self.n, found % self.n, costs

    def _ahead(self, edge: np.ndarray, query: np.ndarray, base: np.ndarray, arrive: np.ndarray, speed: np.ndarray) -> np.ndarray:
        """Costs of the tails; the largest number where an edge does not serve."""
        net, never = self.net, np.iinfo(np.int64).max
        mode, weight = net.mode[edge], net.weight[edge].astype(np.int64)
        foot = -(-weight * 1000 // speed[query])
        ahead = base + np.where(mode == MODES.index(SHUTTLE), weight, foot)
        for code, depart in ((MODES.index(TRANSIT), self._last_trip), (MODES.index(GATE), self._last_through)):
            if len(own := np.flatnonzero(mode == code)):
                until = arrive[query[own]]
                left, serves = depart(edge[own], until - base[own], foot[own])
                ahead[own] = np.where(serves, until - left, never)
        return ahead

    def _last_trip(self, edge: np.ndarray, x: np.ndarray, foot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.keys):
            return x, np.zeros(len(x), bool)
        low = self.net.low[edge].astype(np.int64)
        at = np.searchsorted(self.keys, low * (2 * SPAN) + np.clip(x, 1 - SPAN, SPAN - 1), "right") - 1
        return self.net.departures[np.maximum(at, 0)], (self.net.high[edge] > low) & (at >= low)

    def _last_through(self, edge: np.ndarray, x: np.ndarray, foot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        net, low, high = self.net, self.net.low[edge], self.net.high[edge]
        best, serves = np.full(len(x), -SPAN), np.zeros(len(x), bool)
        for k in range(int((high - low).max())):
            has = low + k < high
            i = np.where(has, low + k, 0)
            left = np.minimum(x, net.closes[i]) - foot
            fits = has & (left >= net.opens[i])
            best, serves = np.where(fits, np.maximum(best, left), best), serves | fits
        return best, serves


def run(sent, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Answers to the queries (qid, vid, arrive_ms, budget_ms, speed_mm_s) of one task; rows of one qid are starts of one query."""
    rows = [b for b in batches if b.num_rows]
    if not rows:
        return
    qid, vid, arrive, budget, speed = (np.asarray(c.to_numpy(), np.int64) for c in pa.Table.from_batches(rows).columns)
    net = sent.value
    queries, first, of = np.unique(qid, return_index=True, return_inverse=True)
    arrive, budget, speed = arrive[first], budget[first], speed[first]
    at = np.minimum(np.searchsorted(net.ids, vid), max(len(net.ids) - 1, 0))
    known = net.ids[at] == vid if len(net.ids) else np.zeros(len(vid), bool)
    # A vertex without edges reaches itself.
    alone = np.unique(np.stack([qid[~known], vid[~known]]), axis=1)
    yield _batch(alone[0], alone[1], np.zeros(alone.shape[1], np.int64))
    if not known.any():
        return
    of, at = of[known], at[known]
    order = np.argsort(of, kind="stable")
    of, at = of[order], at[order]
    side_by_side = max(1, min(len(queries), LABELS // len(net.ids)))
    waves = Waves(net, side_by_side, np.int32 if budget.max() < np.iinfo(np.int32).max else np.int64)
    for low in range(0, len(queries), side_by_side):
        high = min(low + side_by_side, len(queries))
        a, b = np.searchsorted(of, [low, high])
        query, vertex, cost = waves.solve(of[a:b] - low, at[a:b], arrive[low:high], budget[low:high], speed[low:high])
        yield _batch(queries[low:high][query], net.ids[vertex], cost)


def _batch(qid: np.ndarray, vid: np.ndarray, cost: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(qid, pa.int64()), pa.array(vid, pa.int64()), pa.array(cost, pa.int64())], ["qid", "vid", "cost_ms"])
