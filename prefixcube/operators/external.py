"""The sweep with its work on disk, within a memory budget.

The merged suffix relations are parked in the shared scratch folder.  Groups
(the rows of one leading value of a tree) that fit the budget are swept by the
kernel, some groups at a time.  The others go through rounds: the rows of a
depth are read, placed and swept by windows, which spill; their cells go
straight to the sink and the rows of the next depth to the next folder, side by
side.  A rerun goes on after the last complete part; a manifest tells whether
the folder holds parts of the same run.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict

from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import Partial
from ..plans.lattice import rounds
from ..sources import scratch
from ..spec import CubeSpec
from . import forest, packed
from .kernel import CHUNK
from .sweep_kernel import cell_fields, kernel_cells
from .sweep_level import annotate_prefix_support, emit_cells, merge_rows, roots, spawn_children

#: Megabytes that a task may use where nothing is said.
MEMORY_MB = 256


class OverlapRunner:
    """Runs independent jobs at the same time, each in a scheduler pool of its own, so that I/O of one hides behind work of another."""

    def __init__(self, spark: SparkSession, max_jobs: int = 2):
        self.spark, self.max_jobs = spark, max_jobs

    def run(self, *jobs: Callable[[], None]) -> None:
        def pooled(i: int, job: Callable[[], None]) -> None:
            failed: list[BaseException] = []

            def body() -> None:
                self.spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"overlap-{i}")
                try:
                    job()
                except BaseException as e:  # noqa: BLE001  handed to the caller below
                    failed.append(e)

            thread = InheritableThread(target=body)
            thread.start()
            thread.join()
            if failed:
                raise failed[0]

        with ThreadPoolExecutor(self.max_jobs) as pool:
            for done in [pool.submit(pooled, i, job) for i, job in enumerate(jobs)]:
                done.result()


def budget_rows(memory_mb: float, dims: tuple[str, ...], parts: list[Partial]) -> int:
    """Rows that a kernel task can hold: values and codes of each dim, keys, orders, supports and partials, and a child of each."""
    return max(1, int(memory_mb * 2**20) // (24 * (len(dims) + len(parts)) + 96))


def manifest(df: DataFrame, spec: CubeSpec, parts: list[Partial], budget: int, prune: bool) -> str:
    """What a run is: the cube asked for, the plan of the table, and its files with their sizes and times."""
    kinds = [(p.name, p.merge, p.kind) for p in parts]
    said = {"spec": asdict(spec), "parts": kinds, "budget": budget, "prune": prune, "schema": df.schema.simpleString(), "plan": df.semanticHash(), "files": scratch.fingerprint(df.sparkSession, df.inputFiles())}
    return json.dumps(said, sort_keys=True)


def progress(spark: SparkSession, folder: str) -> dict[str, bool | int]:
    """What is complete in ``folder``: the parked forest, the cells of groups that fit, and how many rounds of the others."""
    done = 0
    while scratch.complete(spark, f"{folder}/cells/depth={done}"):
        done += 1
    return {"forest": scratch.complete(spark, f"{folder}/forest"), "fit": scratch.complete(spark, f"{folder}/cells/fit"), "rounds": done}


def sweep_cells(
    df: DataFrame,
    spec: CubeSpec,
    parts: list[Partial],
    num_partitions: int,
    folder: str | None = None,
    memory_mb: float | None = None,
    exchange: str = "hash",
    prune: bool = True,
    max_jobs: int = 2,
) -> DataFrame:
    """All cells in internal form, read from the sink in ``folder``/cells.

    A folder that holds parts of another run (another table, cube or budget) is
    emptied first.  Groups beyond the budget are fewer than rows / budget; they
    are broadcast as two numbers each.
    """
    spark, dims = df.sparkSession, spec.dims
    folder = folder or scratch.scratch_dir(spark)
    budget = budget_rows(MEMORY_MB if memory_mb is None else memory_mb, dims, parts)
    scratch.claim(spark, folder, manifest(df, spec, parts, budget, prune), ("forest", "large", "rows", "cells"))
    if not scratch.complete(spark, f"{folder}/forest"):
        scratch.park(forest.suffixes(df, spec, parts), f"{folder}/forest")
    rows = scratch.unpark(spark, f"{folder}/forest")
    if not scratch.complete(spark, f"{folder}/large"):
        scratch.park(forest.heavy_groups(rows, budget), f"{folder}/large")
    large = scratch.unpark(spark, f"{folder}/large")
    some = not large.isEmpty()
    fields = cell_fields(rows, dims, parts)
    if any(p.merge == "sketch" for p in parts):  # binary states stay on the JVM: every group goes through the rounds
        fits, some, split = False, True, rows.withColumn("heavy_", F.lit(True))
    else:
        fits, split = True, forest.marked(rows, large) if some else rows

    def fit() -> None:
        own = forest.exchange(split.where("not heavy_").drop("heavy_") if some else rows, num_partitions, exchange)
        if not scratch.complete(spark, f"{folder}/cells/fit"):
            scratch.park(kernel_cells(own, dims, parts, spec.min_support, prune, limit=spec.max_dims_in_cell, chunk=min(CHUNK, budget)), f"{folder}/cells/fit")

    def deferred() -> None:
        if not scratch.complete(spark, f"{folder}/rows/depth=0") and not scratch.complete(spark, f"{folder}/cells/depth=0"):
            scratch.park(roots(split.where("heavy_"), dims, parts), f"{folder}/rows/depth=0")
        _rounds(spark, folder, spec, parts, num_partitions, exchange, prune, max_jobs)

    OverlapRunner(spark, max_jobs).run(*[job for job, on in ((fit, fits), (deferred, some)) if on])
    parked = [f"{folder}/cells/fit"] * fits + [f"{folder}/cells/depth={r}" for r in range(rounds(len(dims)))] * some
    return spark.read.schema(fields).parquet(*parked)


def packed_budget(memory_mb: float | None, dims: tuple[str, ...]) -> int:
    return packed.budget_rows(MEMORY_MB if memory_mb is None else memory_mb, len(dims))


def packed_cells(df: DataFrame, spec: CubeSpec, pack: packed.Packing, num_partitions: int, folder: str | None = None, memory_mb: float | None = None) -> DataFrame:
    """The same for packed rows: groups beyond the budget are split in the temp folder of their task, so there are no rounds and one part is parked."""
    spark = df.sparkSession
    folder, budget = folder or scratch.scratch_dir(spark), packed_budget(memory_mb, spec.dims)
    scratch.claim(spark, folder, manifest(df, spec, [], budget, True), ("forest", "large", "rows", "cells"))
    cells = packed.cells(df, spec, pack, num_partitions, budget)
    if not scratch.complete(spark, f"{folder}/cells/fit"):
        scratch.park(cells, f"{folder}/cells/fit")
    return spark.read.schema(cells.schema).parquet(f"{folder}/cells/fit")


def _rounds(spark: SparkSession, folder: str, spec: CubeSpec, parts: list[Partial], num_partitions: int, exchange: str, prune: bool, max_jobs: int) -> None:
    """The rounds of the parked rows, from the first that is not complete."""
    dims, last = spec.dims, rounds(len(spec.dims)) - 1
    runner = OverlapRunner(spark, max_jobs)
    for r in range(last + 1):
        cells_at, next_at = f"{folder}/cells/depth={r}", f"{folder}/rows/depth={r + 1}"
        after = r == last or scratch.complete(spark, next_at) or scratch.complete(spark, f"{folder}/cells/depth={r + 1}")
        if scratch.complete(spark, cells_at) and after:
            continue
        placed = forest.exchange(scratch.unpark(spark, f"{folder}/rows/depth={r}"), num_partitions, exchange)
        noted = annotate_prefix_support(merge_rows(placed, dims, parts), dims, parts)
        jobs: list[Callable[[], None]] = [lambda noted=noted, at=cells_at: scratch.park(emit_cells(noted, dims, parts, spec.min_support, spec.max_dims_in_cell), at)]
        if r < last:
            jobs.append(lambda noted=noted, at=next_at: scratch.park(spawn_children(noted, dims, parts, spec.min_support, prune), at))
        runner.run(*jobs)
        if r:
            scratch.remove(spark, f"{folder}/rows/depth={r - 1}")
