"""Cost-ordered expansion inside one group of edges, for Arrow group maps."""

from __future__ import annotations

import heapq
from collections.abc import Callable

import pyarrow as pa

from ..functions.transfer import cost

LABEL = "qid bigint, vid bigint, tile bigint, cost_ms bigint, arrive_ms bigint, budget_ms bigint, speed_mm_s bigint, outside boolean"
_NAMES = [part.split()[0] for part in LABEL.split(", ")]
_TYPES = [pa.bool_() if part.endswith("boolean") else pa.int64() for part in LABEL.split(", ")]


class Edges:
    """Edges by head, and the transfer over each."""

    def __init__(self, table: pa.Table):
        columns = {c: table.column(c).to_pylist() for c in ("u", "v", "tile_u", "mode", "len_mm", "ride_ms", "open", "trips")}
        self.tail, self.tail_tile, self.mode = columns["u"], columns["tile_u"], columns["mode"]
        self.length, self.ride = columns["len_mm"], columns["ride_ms"]
        self.opening = [[(i["a"], i["b"]) for i in o] if o else [] for o in columns["open"]]
        self.arrivals = [[t["arr"] for t in trips] if trips else [] for trips in columns["trips"]]
        self.departures = [[t["best_dep"] for t in trips] if trips else [] for trips in columns["trips"]]
        self.into: dict[int, list[int]] = {}
        for i, v in enumerate(columns["v"]):
            self.into.setdefault(v, []).append(i)

    def transfer(self, i: int, x: int, speed: int) -> int | None:
        return cost(self.mode[i], x, speed, self.length[i], self.ride[i], self.opening[i], self.arrivals[i], self.departures[i])


def expand_group(edges: Edges, tile: int, known: dict[int, int], fresh: list[int], arrive: int, budget: int, speed: int) -> tuple[dict[int, int], dict[int, tuple[int, int]]]:
    """Improved labels inside the tile, and the best candidates (cost, tile) for vertices outside."""
    best, better, outside = dict(known), {}, {}
    heap = [(known[v], v) for v in fresh]
    heapq.heapify(heap)
    while heap:
        d, v = heapq.heappop(heap)
        if d > best[v]:
            continue
        for i in edges.into.get(v, ()):
            step = edges.transfer(i, arrive - d, speed)
            if step is None or d + step > budget:
                continue
            u, total = edges.tail[i], d + step
            if edges.tail_tile[i] == tile:
                if total < best.get(u, total + 1):
                    best[u] = better[u] = total
                    heapq.heappush(heap, (total, u))
            elif total < outside.get(u, (total + 1, 0))[0]:
                outside[u] = total, edges.tail_tile[i]
    return better, outside


def solve(tile: int, labels: pa.Table, edges: pa.Table) -> pa.Table:
    """Both kinds of labels of every query that has fresh ones in the tile."""
    out: list[tuple] = []
    if labels.num_rows and edges.num_rows:
        own = Edges(edges)
        queries: dict[int, tuple[dict[int, int], list[int], tuple[int, int, int]]] = {}
        for qid, vid, cost_ms, arrive, budget, speed, fresh in zip(*(labels.column(c).to_pylist() for c in ("qid", "vid", "cost_ms", "arrive_ms", "budget_ms", "speed_mm_s", "fresh")), strict=True):
            known, starts, _ = queries.setdefault(qid, ({}, [], (arrive, budget, speed)))
            known[vid] = cost_ms
            if fresh:
                starts.append(vid)
        for qid, (known, starts, asked) in queries.items():
            better, outside = expand_group(own, tile, known, starts, *asked)
            out += [(qid, v, tile, d, *asked, False) for v, d in better.items()]
            out += [(qid, v, t, d, *asked, True) for v, (d, t) in outside.items()]
    columns = list(zip(*out, strict=True)) if out else [[]] * len(_NAMES)
    return pa.table({n: pa.array(c, t) for n, c, t in zip(_NAMES, columns, _TYPES, strict=True)})


def group_map(key: tuple, labels: pa.Table, edges: pa.Table) -> pa.Table:
    return solve(key[0].as_py(), labels, edges)  # the key is the tile, then its salt


GROUP_MAP: Callable = group_map
