"""The runtime experiments: medians by budget, zoom and size, the crossover, and what release costs.

python experiments.py [sf_dir] [repeats] [network ...] prints one JSON line for each table.
"""

from __future__ import annotations

import json
import os
import sys

from pyspark.sql import SparkSession

MINUTES, ZOOMS, SIZES = [5, 15, 30], [13, 14, 15, 16, 17], [100, 400, 800]


def main() -> None:
    sf_dir = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    repeats = int(sys.argv[2]) if len(sys.argv) > 2 else 25
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from tilereach.plans import runtime, tune
    from tilereach.sources import networks

    def tell(name: str, table: str, frame) -> None:
        print(json.dumps({"network": name, "table": table, "repeats": repeats, "rows": [{k: round(v, 4) if isinstance(v, float) else v for k, v in r.asDict().items()} for r in frame.collect()]}), flush=True)

    for name in sys.argv[3:] or ["grid", "radial"]:
        net = runtime.loaded(networks.NETWORKS[name](spark, sf_dir))
        times = runtime.by_budget(spark, net, MINUTES, repeats)
        tell(name, "by_budget", times)
        tell(name, "release_effect", runtime.release_effect(times))
        print(json.dumps({"network": name, "table": "crossover", "minutes": runtime.crossover(times)}), flush=True)
        zooms = runtime.by_zoom(spark, net, ZOOMS, MINUTES, repeats)
        tell(name, "by_zoom", zooms)
        for agg in ("mean", "median"):
            tell(name, f"best_zoom_{agg}", tune.best_zoom(zooms, agg))
        sizes = runtime.by_size(spark, net, SIZES, repeats)
        tell(name, "by_size", sizes)
        tell(name, "slopes", runtime.slopes(sizes))


if __name__ == "__main__":
    main()
