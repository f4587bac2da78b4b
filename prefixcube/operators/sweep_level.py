"""The sweep as rounds of windows over one tagged relation, all on the JVM.

A round holds the nodes of equal depth of all trees.  Its rows are merged,
sorted once in their partition, and one window for each dim gives the support
of every prefix; the first row of a run gives the cell, and every row gives a
child row for each slot whose prefix is frequent.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable
from dataclasses import replace
from functools import reduce
from itertools import count

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.measures import Partial, merged
from ..plans.lattice import rounds
from ..sources import scratch
from ..spec import CubeSpec
from . import forest
from .forest import TAGS, Placement, kept_up_to

#: Sweeps whose rounds are kept; those of older ones are freed, and would be computed again from their lineage.
KEPT_SWEEPS = 4
_kept: deque[list[DataFrame]] = deque()


def rounds_kept_in_memory() -> Callable[[DataFrame], DataFrame]:
    """For one sweep: keeps a round where it is, with its placement; lost blocks are computed again."""
    own: list[DataFrame] = []
    _kept.append(own)
    while len(_kept) > KEPT_SWEEPS:
        for old in _kept.popleft():
            old.unpersist()

    def keep(df: DataFrame) -> DataFrame:
        own.append(df.persist(StorageLevel.MEMORY_AND_DISK))
        return own[-1]

    return keep


def rounds_kept_on_disk(spark: SparkSession) -> Callable[[DataFrame], DataFrame]:
    """For one sweep: writes a round to the shared folder, which cuts its lineage."""
    folder, numbers = scratch.scratch_dir(spark), count()

    def keep(df: DataFrame) -> DataFrame:
        path = f"{folder}/round={next(numbers)}"
        scratch.park(df, path)
        return spark.read.schema(df.schema).parquet(path)

    return keep


def _keys(dims: tuple[str, ...]) -> list[str]:
    return [*TAGS, "mask", "plen", "slot", *dims]


def merge_rows(rows: DataFrame, dims: tuple[str, ...], parts: list[Partial]) -> DataFrame:
    """Equal rows of a node become one; the placement by (root, lead) serves, so nothing moves."""
    return rows.groupBy(*_keys(dims)).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])


def roots(placed: DataFrame, dims: tuple[str, ...], parts: list[Partial]) -> DataFrame:
    """Placed suffix rows as the nodes of round 0: plen 0, or as many as are pinned where refined."""
    pinned = F.col("root").bitwiseAND(F.lit(63)).cast("int")
    return placed.select(*TAGS, F.shiftright("root", 6).alias("mask"), pinned.alias("plen"), (pinned + 1).alias("slot"), *dims, "n", *[p.name for p in parts])


def _after(mask: Column, g: int, d: int) -> Column:
    """Bits of the kept dims after g."""
    return F.bitwise_not(mask).bitwiseAND(F.lit((1 << (d - 1 - g)) - 1))


SUPPORT_VIA = ("window", "agg_join")


def annotate_prefix_support(rows: DataFrame, dims: tuple[str, ...], parts: list[Partial], via: str = "window") -> DataFrame:
    """Adds, for every dim g, the support s_g and merged measures of the prefix up to g, and whether the row is its run's first.

    ``via``: ``window``, one sort and d windows over it, or ``agg_join``, an
    aggregate for each prefix, joined to the rows; it reads ``rows`` d + 1
    times, so they should be parked.
    """
    if via not in SUPPORT_VIA:
        raise ValueError(f"support_via is one of {SUPPORT_VIA}")
    node = [*TAGS, "mask", "plen", "slot"]
    if via == "agg_join":
        source = rows
        for g in range(len(dims)):
            prefix, rest = [*node, *dims[: g + 1]], F.struct(*dims[g + 1 :]) if g < len(dims) - 1 else F.lit(1)
            runs = source.groupBy(*prefix).agg(F.sum("n").alias(f"s_{g}"), *[merged(p).alias(f"{p.name}_{g}") for p in parts], F.min(rest).alias(f"least_{g}"))
            runs = runs.select(*[F.col(c).alias(f"_{c}") for c in prefix], f"s_{g}", *[f"{p.name}_{g}" for p in parts], f"least_{g}")
            same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in prefix])
            rows = rows.join(runs, same).withColumn(f"first_{g}", rest.eqNullSafe(F.col(f"least_{g}"))).drop(*[f"_{c}" for c in prefix], f"least_{g}")
        return rows
    rows = rows.sortWithinPartitions(*_keys(dims))
    columns = []
    for g in range(len(dims)):
        run = Window.partitionBy(*node, *dims[: g + 1])
        columns.append(F.sum("n").over(run).alias(f"s_{g}"))
        for p in parts:
            merge = {"sum": F.sum, "min": F.min, "max": F.max, "sketch": F.hll_union_agg}[p.merge]
            columns.append(merge(p.name).over(run).alias(f"{p.name}_{g}"))
        if g < len(dims) - 1:
            columns.append((F.row_number().over(run.orderBy(*dims[g + 1 :])) == 1).alias(f"first_{g}"))
        else:
            columns.append(F.lit(True).alias(f"first_{g}"))
    return rows.select("*", *columns)


def emit_cells(rows: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, limit: int | None = None) -> DataFrame:
    """Frequent cells of the prefixes longer than the fixed one, in internal form."""
    d, types = len(dims), dict(rows.dtypes)
    mask = F.col("mask")
    structs = []
    for g in range(d):
        rank = kept_up_to(mask, g, d)
        on = F.col(f"first_{g}") & (mask.bitwiseAND(F.lit(1 << (d - 1 - g))) == 0) & (rank > F.col("plen")) & (F.col(f"s_{g}") >= min_support)
        if limit is not None:
            on = on & (rank <= limit)
        structs.append(
            F.struct(
                on.alias("on"),
                mask.bitwiseOR(F.lit((1 << (d - 1 - g)) - 1)).alias("cuboid"),
                *[(F.col(c) if i <= g else F.lit(None).cast(types[c])).alias(f"v{i}") for i, c in enumerate(dims)],
                F.col(f"s_{g}").alias("support"),
                *[F.col(f"{p.name}_{g}").alias(p.name) for p in parts],
            )
        )
    cells = rows.select(F.inline(F.filter(F.array(*structs), lambda x: x["on"])))
    return cells.select("cuboid", *[F.col(f"v{i}").alias(c) for i, c in enumerate(dims)], "support", *[p.name for p in parts])


def spawn_children(rows: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, prune: bool = True) -> DataFrame:
    """Rows of frequent prefixes without the dim that follows, merged; nothing moves."""
    d, types = len(dims), dict(rows.dtypes)
    mask, structs = F.col("mask"), []
    for g in range(d - 2):
        rank, after = kept_up_to(mask, g, d), _after(mask, g, d)
        on = (mask.bitwiseAND(F.lit(1 << (d - 1 - g))) == 0) & (rank >= F.col("slot")) & (F.bit_count(after) >= 2)
        if prune:
            on = on & (F.col(f"s_{g}") >= min_support)
        nearest = F.expr(f"shiftleft(1L, length(bin(~mask & {(1 << (d - 1 - g)) - 1})) - 1)")
        structs.append(F.struct(on.alias("on"), mask.bitwiseOR(nearest).alias("child"), rank.alias("length")))
    if not structs:
        return rows.where("false").select(*_keys(dims), "n", *[p.name for p in parts])
    grown = rows.select("*", F.inline(F.filter(F.array(*structs), lambda x: x["on"])))
    child = F.col("child")
    out = grown.select(
        *TAGS,
        child.alias("mask"),
        F.col("length").alias("plen"),
        F.col("length").alias("slot"),
        *[F.when(child.bitwiseAND(F.lit(1 << (d - 1 - i))) == 0, F.col(c)).otherwise(F.lit(None).cast(types[c])).alias(c) for i, c in enumerate(dims)],
        "n",
        *[p.name for p in parts],
    )
    return merge_rows(out, dims, parts)


def sweep_rounds(
    placed: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, prune: bool = True, limit: int | None = None, via: str = "window", keep: Callable[[DataFrame], DataFrame] = lambda df: df
) -> list[DataFrame]:
    """The cells of every round; the number of rounds is known beforehand, so nothing is counted."""
    rows, out = merge_rows(roots(placed, dims, parts), dims, parts), []
    last = rounds(len(dims)) - 1
    for r in range(last + 1):
        if r < last or via == "agg_join":
            rows = keep(rows)
        rows_ = annotate_prefix_support(rows, dims, parts, via)
        out.append(emit_cells(rows_, dims, parts, min_support, limit))
        if r < last:
            rows = spawn_children(rows_, dims, parts, min_support, prune)
    return out


def sweep_cells(df: DataFrame, spec: CubeSpec, parts: list[Partial], how: Placement, prune: bool = True, via: str = "window") -> DataFrame:
    """All cells of the forest in internal form; one exchange for all trees, or one for each."""
    from .sweep_kernel import within

    if how.parallel == "local":
        how = replace(how, parallel="single", num_partitions=1, heavy_threshold=0)
    placed, more = forest.placed(df, spec, parts, how)
    d, found = len(spec.dims), []
    keep = rounds_kept_on_disk(df.sparkSession) if via == "agg_join" else rounds_kept_in_memory()
    for j, rows in enumerate(placed):
        found += sweep_rounds(rows, spec.dims, parts, spec.min_support, prune, spec.max_dims_in_cell, via, keep)[: max(1, d - j) if len(placed) > 1 else d]
    cells = reduce(DataFrame.unionByName, found)
    return cells if more is None else cells.unionByName(within(more, spec))
