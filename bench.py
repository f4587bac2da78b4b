"""Headline queries, each from scan to sink: one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1) and BENCH_CPUS (default: all) choose data and cores.
"""

from __future__ import annotations

import json
import os
import statistics
import sys

from pyspark.sql import SparkSession

from prefixcube.cube import full_cube, iceberg_cube
from prefixcube.plans import metrics, workloads
from prefixcube.plans.workloads import EQUAL_SPARSITY, synthetic

METHODS = {
    "sweep": {},
    "sweep_level": {"strategy": "level"},
    "sweep_external": {"mode": "external"},
    "naive_cube": {"method": "naive_cube"},
    "chain_only": {"method": "chain_only"},
    "bottom_up": {"method": "bottom_up"},
    "folded_tree": {"method": "folded_tree"},
    "task_tree": {"method": "task_tree"},
}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", os.cpu_count() or 4))
    sf = sf_dir.rstrip("/").rsplit("sf", 1)[-1]
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName("bench")
        .config("spark.sql.shuffle.partitions", str(2 * cpus))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    dense, border, middle, thin, sparse = EQUAL_SPARSITY.get(sf, EQUAL_SPARSITY["0.01"])
    six = {
        "dense": synthetic("dense", (dense,) * 6, 10),
        "normal": synthetic("normal", ((middle + thin) // 2,) * 6, 10),
        "sparse": synthetic("sparse", (sparse,) * 6, 10),
        "normal_m100": synthetic("normal_m100", ((middle + thin) // 2,) * 6, 100),
    }
    runs = {"events4_m5": (workloads.events4, "sweep"), "lineitem6_m10": (workloads.lineitem6, "sweep"), "star6_m100": (workloads.star6, "sweep"), "weblog_m5": (workloads.weblog, "sweep"), "grid8_m50": (workloads.grid8, "sweep")}
    for point, w in six.items():
        for method in METHODS if point == "normal" else ("sweep", "bottom_up", "folded_tree"):
            runs[f"{point}_{method}"] = (w, method)
    runs |= {f"full_c8_{m}": (synthetic("full", (8,) * 6, 1), m) for m in ("sweep", "bottom_up", "folded_tree", "chain_only")}

    def once(w: workloads.Workload, method: str) -> float:
        make = full_cube if w.min_support == 1 else iceberg_cube
        return metrics.timed(lambda: make(w.table(spark, sf_dir), w.spec(), **METHODS[method]))

    for method in METHODS:
        once(workloads.events4, method)  # starts the Python workers and compiles code
    times = {name: round(statistics.median(once(w, m) for _ in range(int(os.environ.get("BENCH_REPEATS", 2)))), 3) for name, (w, m) in runs.items()}
    by = {m: [times[f"{p}_{m}"] for p in six] for m in ("sweep", "bottom_up", "folded_tree")}
    total = round(sum(v for k, v in times.items() if runs[k][1] == "sweep"), 3)
    cells = iceberg_cube(six["normal"].table(spark, sf_dir), six["normal"].spec()).count()
    print(
        json.dumps(
            {
                "metric": "seconds of all sweep queries, scan to sink",
                "value": total,
                "unit": "sec",
                "queries": times,
                "sf": sf,
                "cpus": cpus,
                "stability": {m: round(v, 2) for m, v in metrics.stability(by).items()},
                "external_over_memory": round(times["normal_sweep_external"] / times["normal_sweep"], 2),
                "normal_cells": cells,
            }
        )
    )
    spark.stop()


if __name__ == "__main__":
    sys.exit(main())
