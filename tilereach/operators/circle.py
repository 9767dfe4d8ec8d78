"""Discs instead of squares: what a load by circular range would bring."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..sources.networks import Network


def greedy_discs(vertices: DataFrame, net: Network, radius_u: int) -> DataFrame:
    """(qid, radius_u, chunks, loaded, settled): in order of cost, a vertex outside all discs so far loads the disc around it.

    The order makes this one pass for each query, so queries are the unit of work.
    """
    ship(vertices.sparkSession)
    place = net.vertices.select("vid", "lon_u", "lat_u")
    settled = vertices.join(place, "vid")
    box = settled.groupBy("qid").agg(*(f(c).alias(f"{n}_{c}") for c in ("lon_u", "lat_u") for f, n in ((F.min, "least"), (F.max, "most"))))
    inside = F.lit(True)
    for c in ("lon_u", "lat_u"):
        inside = inside & F.col(c).between(F.col(f"least_{c}") - radius_u, F.col(f"most_{c}") + radius_u)
    near = box.join(place, inside).select(F.col("qid").alias("asked"), "lon_u", "lat_u")

    def run(key: tuple, own: pa.Table, around: pa.Table) -> pa.Table:
        cells: dict[tuple[int, int], list[int]] = {}
        xs, ys = around.column("lon_u").to_pylist(), around.column("lat_u").to_pylist()
        for i, (x, y) in enumerate(zip(xs, ys, strict=True)):
            cells.setdefault((x // radius_u, y // radius_u), []).append(i)
        loaded, chunks, at = set(), 0, {(x, y): i for i, (x, y) in enumerate(zip(xs, ys, strict=True))}
        for _, _, x, y in sorted(zip(*(own.column(c).to_pylist() for c in ("cost_ms", "vid", "lon_u", "lat_u")), strict=True)):
            if at[x, y] in loaded:
                continue
            chunks += 1
            for i in (-1, 0, 1):
                for j in (-1, 0, 1):
                    loaded.update(k for k in cells.get((x // radius_u + i, y // radius_u + j), ()) if (xs[k] - x) ** 2 + (ys[k] - y) ** 2 <= radius_u * radius_u)
        return pa.table({"qid": pa.array([key[0].as_py()], pa.int64()), "radius_u": pa.array([radius_u], pa.int64()), "chunks": pa.array([chunks], pa.int64()), "loaded": pa.array([len(loaded)], pa.int64()), "settled": pa.array([own.num_rows], pa.int64())})

    return settled.groupBy("qid").cogroup(near.groupBy("asked")).applyInArrow(run, "qid bigint, radius_u bigint, chunks bigint, loaded bigint, settled bigint")
