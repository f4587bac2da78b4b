"""Questions to a cube that exists already."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lattice import mask_of


def mask(dims: tuple[str, ...], kept: tuple[str, ...]) -> int:
    unknown = set(kept) - set(dims)
    if unknown:
        raise ValueError(f"no such dims: {sorted(unknown)}")
    return mask_of(tuple(sorted(dims.index(c) for c in kept)), len(dims))


def cuboid(cube: DataFrame, dims: tuple[str, ...], kept: tuple[str, ...]) -> DataFrame:
    """One group-by: its dims, support and measures."""
    return cube.where(F.col("cuboid") == mask(dims, kept)).drop("cuboid", *[c for c in dims if c not in kept])


def _equal(values: dict[str, object]) -> Column:
    return reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.lit(v)) for c, v in values.items()], F.lit(True))


def cell(cube: DataFrame, dims: tuple[str, ...], values: dict[str, object]) -> DataFrame:
    """One row: the cell's support, or null and ``below support`` if it is not in the cube."""
    found = cube.where((F.col("cuboid") == mask(dims, tuple(values))) & _equal(values)).agg(F.max("support").alias("support"))
    return found.withColumn("answer", F.when(F.col("support").isNull(), "below support").otherwise("cell"))


def slice_(cube: DataFrame, dims: tuple[str, ...], dim: str, value: object) -> DataFrame:
    """All cells that keep the dim with this value."""
    bit = 1 << (len(dims) - 1 - dims.index(dim))
    return cube.where((F.col("cuboid").bitwiseAND(F.lit(bit)) == 0) & F.col(dim).eqNullSafe(F.lit(value)))


def dice(cube: DataFrame, dims: tuple[str, ...], preds: dict[str, Column]) -> DataFrame:
    """Cells that keep all dims of ``preds`` and meet their conditions."""
    bits = sum(1 << (len(dims) - 1 - dims.index(c)) for c in preds)
    return cube.where(reduce(lambda a, b: a & b, preds.values(), F.col("cuboid").bitwiseAND(F.lit(bits)) == 0))


def rollup(cube: DataFrame, dims: tuple[str, ...], values: dict[str, object], dim: str) -> DataFrame:
    """The cell above a cell: without one of its dims."""
    up = {c: v for c, v in values.items() if c != dim}
    return cube.where((F.col("cuboid") == mask(dims, tuple(up))) & _equal(up))


def drilldown(cube: DataFrame, dims: tuple[str, ...], values: dict[str, object], dim: str) -> DataFrame:
    """The cells below a cell: with one dim more."""
    return cube.where((F.col("cuboid") == mask(dims, (*values, dim))) & _equal(values))


def raise_support(cube: DataFrame, m: int) -> DataFrame:
    """The cube of a higher support, from a cube of a lower one."""
    return cube.where(F.col("support") >= m)


def top_cells(cube: DataFrame, dims: tuple[str, ...], k: int) -> DataFrame:
    """The k largest cells of every cuboid; ties by the dims' values, nulls first."""
    order = Window.partitionBy("cuboid").orderBy(F.desc("support"), *dims)
    return cube.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def diff(a: DataFrame, b: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Cells whose supports differ; a missing cell counts 0."""
    x, y = (c.select("cuboid", *dims, F.col("support").alias(n)) for c, n in ((a, "left_support"), (b, "right_support")))
    y = y.select(*[F.col(c).alias(f"_{c}") for c in ("cuboid", *dims)], "right_support")
    on = reduce(lambda p, q: p & q, [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in ("cuboid", *dims)])
    both = x.join(y, on, "full")
    at = F.col("left_support").isNull()
    out = both.select(
        F.coalesce("cuboid", "_cuboid").alias("cuboid"),
        *[F.when(at, F.col(f"_{c}")).otherwise(F.col(c)).alias(c) for c in dims],
        F.coalesce("left_support", F.lit(0)).alias("left_support"),
        F.coalesce("right_support", F.lit(0)).alias("right_support"),
    )
    return out.where("left_support <> right_support")


def answer(full: DataFrame, dims: tuple[str, ...], kept: tuple[str, ...], measures: tuple[str, ...] = ()) -> DataFrame:
    """A group-by from the smallest cuboid of a full cube that covers it, by summed supports and sums.

    The size of every covering cuboid is counted, which is one row a cuboid.
    """
    bits = (1 << len(dims)) - 1 - mask(dims, kept)
    sizes = full.where(F.bitwise_not(F.col("cuboid")).bitwiseAND(F.lit(bits)) == bits).groupBy("cuboid").count().collect()
    if not sizes:
        raise ValueError("no cuboid covers these dims; only a full cube can answer")
    best = min(sizes, key=lambda r: (r["count"], r["cuboid"]))["cuboid"]
    return full.where(F.col("cuboid") == best).groupBy(*kept).agg(F.sum("support").alias("support"), *[F.sum(c).alias(c) for c in measures])


def share_of_parent(cube: DataFrame, dims: tuple[str, ...], kept: tuple[str, ...]) -> DataFrame:
    """Cells of a group-by with their share of the cell without its last dim (among cells of the cube)."""
    one = cuboid(cube, dims, kept)
    return one.withColumn("share", F.round(F.col("support") / F.sum("support").over(Window.partitionBy(*kept[:-1])), 6))
