"""The experiments: every figure as a list of points, each measured from scan to sink.

    python -m prefixcube.plans.experiments FIGURE [SF_DIR] [--cores 1,2,4]

prints one JSON line for each point and method.  Scaling figures start a
session of its own for each number of cores.
"""

from __future__ import annotations

import json
import subprocess
import sys

from pyspark.sql import SparkSession

from . import metrics
from .workloads import EQUAL_SPARSITY, MIX_CARDS, Workload, grid8, synthetic, tenths, weblog, weblog_skew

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
COMPARED = ("sweep", "bottom_up", "folded_tree")


def sequential(sf: str) -> dict[str, list[tuple[Workload, tuple[str, ...]]]]:
    """Figures 6 to 12: the sweep against the compared methods."""
    c10, c22, c25, c80, c100 = EQUAL_SPARSITY[sf]
    sweep = sorted({c10, (c10 + c22) // 2, c22, c25, (c25 + c80) // 2, c80, c100})
    return {
        "6a": [(synthetic(f"c{c}", (c,) * 6, 1), COMPARED) for c in (4, 8, 16, 32, 64)],
        "6b": [(synthetic(f"c160_n{k}", (160,) * 6, 1, where=tenths(k)), COMPARED) for k in (2, 6, 10)],
        "7a": [(synthetic(f"c{c}", (c,) * 6, 10), COMPARED) for c in sweep],
        "7b": [(synthetic(f"c{c}", (c,) * 6, 100), COMPARED) for c in sweep],
        "8a": [(synthetic(f"n{k}", (c22,) * 6, 10, where=tenths(k)), COMPARED) for k in (2, 4, 6, 8, 10)],
        "8b": [(synthetic(f"n{k}", (c80,) * 6, 10, where=tenths(k)), COMPARED) for k in (2, 4, 6, 8, 10)],
        "9a": [(synthetic(f"n{k}", (c10,) * 6, 10, where=tenths(k)), COMPARED) for k in (2, 6, 10)],
        "9b": [(synthetic(f"n{k}", (c100,) * 6, 10, where=tenths(k)), COMPARED) for k in (2, 6, 10)],
        "10a": [(synthetic(f"d{d}", (c10,) * d, 10), COMPARED) for d in (3, 4, 5, 6, 7, 8)],
        "10b": [(synthetic(f"d{d}", (c100,) * d, 10), COMPARED) for d in (3, 4, 5, 6, 7, 8)],
        "11a": [(synthetic(f"m{m}", (c10,) * 6, m), COMPARED) for m in (1, 2, 5, 10, 50, 100, 500)],
        "11b": [(synthetic(f"m{m}", (c100,) * 6, m), COMPARED) for m in (1, 2, 5, 10, 50, 100, 500)],
        "12a": [(synthetic(f"s{s}", (c10,) * 6, 10, skew=s), COMPARED) for s in (0, 1, 2, 3)],
        "12b": [(synthetic(f"s{s}", (c100,) * 6, 10, skew=s), COMPARED) for s in (0, 1, 2, 3)],
        "13a": [(synthetic(f"d{d}_n{k}", (70,) * d, 20, where=tenths(k)), ("sweep", "sweep_external")) for d in (6, 8, 10) for k in (5, 10)],
        "13b": [(synthetic("d10", (70,) * 10, 20), ("sweep", "sweep_external@0.25", "sweep_external@4", "sweep_external@64"))],
    }


def scaling() -> dict[str, list[Workload]]:
    """Figures 14 to 20: the sweep over numbers of cores."""
    return {
        "14": [synthetic(f"n{k}", (12,) * 10, 50, where=tenths(k)) for k in (2, 5, 10)],
        "15": [synthetic(f"d{d}", (12,) * d, 50) for d in (8, 9, 10, 11)],
        "16": [synthetic(f"mix{n}", c, 50) for n, c in MIX_CARDS.items()],
        "17": [synthetic(f"m{m}", (12,) * 10, m) for m in (10, 50, 100, 250)],
        "18": [weblog, weblog_skew],
        "19": [grid8.with_(name=f"m{m}", min_support=m) for m in (2, 5, 10)],
        "20": [synthetic(f"full_n{k}", (12,) * 8, 1, where=tenths(k)) for k in (2, 5, 10)],
    }


def session(cores: int) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(2 * cores))
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.scheduler.mode", "FAIR")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def measure(spark: SparkSession, w: Workload, method: str, sf_dir: str) -> dict[str, object]:
    from ..cube import iceberg_cube

    name, _, budget = method.partition("@")
    options = dict(METHODS[name]) | ({"memory_mb": float(budget)} if budget else {})
    seconds = metrics.timed(lambda: iceberg_cube(w.table(spark, sf_dir), w.spec(), **options))
    return {"point": w.name, "m": w.min_support, "method": method, "seconds": round(seconds, 3)}


def main(args: list[str]) -> None:
    figure, sf_dir = args[0], next((a for a in args[1:] if a.startswith("/")), "/root/testdata/sf0.1")
    sf = sf_dir.rsplit("sf", 1)[-1]
    if figure in (points := sequential(sf)):
        spark, times = session(8), {}
        for i, (w, methods) in enumerate(points[figure]):
            for method in methods:
                if i == 0:
                    measure(spark, w, method, sf_dir)  # starts workers and compiles code
                r = measure(spark, w, method, sf_dir)
                times.setdefault(method, []).append(r["seconds"])
                print(json.dumps({"figure": figure, **r}), flush=True)
        print(json.dumps({"figure": figure, "stability": {k: round(v, 2) for k, v in metrics.stability(times).items()}}))
    elif figure in (points := scaling()):
        cores = [int(c) for c in (args[args.index("--cores") + 1] if "--cores" in args else "1,2,4,8").split(",")]
        if "--child" in args:
            spark = session(cores[0])
            for i, w in enumerate(points[figure]):
                for _ in range(1 + (i == 0)):
                    r = measure(spark, w, "sweep", sf_dir)
                print(json.dumps({"figure": figure, "cores": cores[0], **r}), flush=True)
            return
        found: dict[str, dict[int, float]] = {}
        for c in cores:
            out = subprocess.run([sys.executable, "-m", __spec__.name, figure, sf_dir, "--cores", str(c), "--child"], capture_output=True, text=True, check=True).stdout
            for line in out.splitlines():
                if line.startswith("{"):
                    print(line, flush=True)
                    r = json.loads(line)
                    found.setdefault(r["point"], {})[c] = r["seconds"]
        for point, times in found.items():
            print(json.dumps({"figure": figure, "point": point, "speedup": {p: round(s, 2) for p, (s, _) in metrics.speedup(times).items()}}))
    else:
        sys.exit(f"no figure {figure}; there are {', '.join([*sequential(sf), *scaling()])}")


if __name__ == "__main__":
    main(sys.argv[1:])
