"""The bottom-up partitioner: from one-dim cells to longer ones, splitting the rows of frequent cells only."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.measures import Partial, merged
from .. import forest
from ..kernel import Cells, Kernel, run_kernel
from ..sweep_kernel import cell_fields, checked, roots_of


def _kernel(base: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, num_partitions: int, limit: int | None) -> DataFrame:
    checked(parts)
    d, merges = len(dims), tuple(p.merge for p in parts)
    placed = forest.exchange(forest.raw_suffixes(base, dims, parts), num_partitions).sortWithinPartitions(*forest.TAGS)

    def work(table: pa.Table, codes: list[np.ndarray], sizes: tuple[int, ...], n: np.ndarray, values: list[np.ndarray], cells: Cells) -> Iterator[None]:
        kernel = Kernel(d, min_support, merges, sizes, limit=limit, emit=cells.add)
        for code, use in roots_of(table):
            yield from kernel.bottom_up(forest.root_node(code, d).kept[0], [c[use] for c in codes], n[use], [v[use] for v in values])

    return run_kernel(placed, dims, [(p.name, p.kind) for p in parts], work, cell_fields(placed, dims, parts), forest.TAGS)


def bottom_up(base: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, num_partitions: int, strategy: str = "kernel", limit: int | None = None) -> DataFrame:
    """``kernel``: the recursion inside tasks; a cell's first dim places it, and rows travel unmerged, as nothing is aggregated top-down.

    ``level``: one round for each cell length; every row is carried once for
    each frequent cell that holds it and meets the next dims by joins.
    """
    if strategy == "kernel":
        return _kernel(base, dims, parts, min_support, num_partitions, limit)
    if strategy != "level":
        raise ValueError("strategy is kernel or level")
    d, types = len(dims), dict(base.dtypes)
    states = [p.name for p in parts]
    # a row in a cell: the cell's mask, its last dim, and the row
    rows = base.select(F.lit((1 << d) - 1).cast("bigint").alias("mask"), F.lit(-1).alias("last"), *dims, "n", *states)
    found = []
    for length in range(1, (limit or d) + 1):
        steps = F.array(*[F.struct(F.lit(k).alias("k"), F.lit(1 << (d - 1 - k)).cast("bigint").alias("bit")) for k in range(d)])
        longer = rows.select("*", F.inline(F.filter(steps, lambda x: x["k"] > F.col("last")))).withColumn("mask", F.col("mask") - F.col("bit"))
        values = {c: F.when(F.col("mask").bitwiseAND(F.lit(1 << (d - 1 - i))) == 0, F.col(c)) for i, c in enumerate(dims)}
        longer = longer.select("mask", F.col("k").alias("last"), *dims, *[values[c].alias(f"_v{i}") for i, c in enumerate(dims)], "n", *states)
        keys = ["mask", *[f"_v{i}" for i in range(d)]]
        cells = longer.groupBy(*keys).agg(F.sum("n").alias("support"), *[merged(p) for p in parts]).where(F.col("support") >= min_support)
        found.append(cells.select(F.col("mask").alias("cuboid"), *[F.col(f"_v{i}").cast(types[c]).alias(c) for i, c in enumerate(dims)], "support", *states))
        if length < (limit or d):
            frequent = cells.select(*[F.col(k).alias(f"f_{k}") for k in keys])
            on = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(f"f_{k}")) for k in keys])
            rows = longer.join(frequent, on, "left_semi").select("mask", "last", *dims, "n", *states)
    return reduce(DataFrame.unionByName, found)
