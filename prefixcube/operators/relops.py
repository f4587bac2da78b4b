"""Relational operators that users need around cubes, as compositions of built-in ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, keys: list[str], at: str, since: str, values: list[str]) -> DataFrame:
    """For every left row the ``values`` of the last right row with equal keys and ``since`` <= ``at``.

    One shuffle by the keys: both sides are stacked, sorted by time (right rows
    first at equal times, so ties count) and the last right row is carried on.
    """
    stacked = left.withColumns({"_t": F.col(at), "_side": F.lit(1)} | {f"_r_{v}": F.lit(None).cast(dict(right.dtypes)[v]) for v in values})
    other = right.select(*keys, F.col(since).alias("_t"), F.lit(0).alias("_side"), *[F.col(v).alias(f"_r_{v}") for v in values])
    both = stacked.unionByName(other, allowMissingColumns=True)
    order = Window.partitionBy(*keys).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.last(F.when(F.col("_side") == 0, F.struct(*[F.col(f"_r_{v}") for v in values])), ignorenulls=True).over(order)
    return both.withColumn("_last", last).where("_side = 1").select(*left.columns, *[F.col(f"_last._r_{v}").alias(v) for v in values])


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Pairs with low <= at < high: ranges are cut into bins of ``width``, points meet their bin, the exact test follows.

    A plain inequality join compares everything with everything; this one is an
    equi-join.  ``width`` near the usual length of a range is best.
    """
    cut = ranges.where(F.col(low) < F.col(high)).withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return points.withColumn("_bin", F.floor(F.col(at) / width)).join(cut, "_bin").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_bin")


def salted_join(large: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """An equi-join whose hot keys are spread over ``salts`` tasks; ``small`` is copied that often."""
    left = large.withColumn("_salt", F.pmod(F.xxhash64(*large.columns), F.lit(salts)).cast("int"))
    right = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, [key, "_salt"]).drop("_salt")


def binned(column: Column, edges: list[float]) -> Column:
    """Number of the bin that holds the value: 0 below the first edge."""
    out = F.lit(0)
    for e in edges:
        out = out + (column >= F.lit(e)).cast("int")
    return F.when(column.isNotNull(), out)
