"""The base relation: equal rows merged, with their support."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import Partial, merged, partials
from ..spec import CubeSpec


def spec_partials(df: DataFrame, spec: CubeSpec) -> list[Partial]:
    return partials(spec, dict(df.dtypes))


def base_cuboid(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """dims, n, partial measures: one row for each distinct combination.

    A null dim is a value.  Fractional keys keep their type here; scale them to
    whole numbers first where float equality matters.  With ``weight``, n is
    its sum (a null weight counts 0).
    """
    n = F.count(F.lit(1)) if spec.weight is None else F.coalesce(F.sum(F.col(spec.weight).cast("bigint")), F.lit(0))
    return df.groupBy(*spec.dims).agg(n.alias("n"), *[p.first.alias(p.name) for p in spec_partials(df, spec)])


def merge_bases(a: DataFrame, b: DataFrame, spec: CubeSpec, parts: list[Partial]) -> DataFrame:
    """The base relation of two inputs together; thresholds apply afterwards."""
    return a.unionByName(b).groupBy(*spec.dims).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])


def apex(base: DataFrame, spec: CubeSpec, parts: list[Partial]) -> DataFrame:
    """The cell over all rows, in internal form (cuboid, dims, support, partials); no row below the support."""
    total = base.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("support"), *[merged(p) for p in parts])
    empty = [F.lit(None).cast(t).alias(c) for c, t in base.dtypes if c in spec.dims]
    return total.where(F.col("support") >= spec.min_support).select(F.lit((1 << len(spec.dims)) - 1).cast("bigint").alias("cuboid"), *empty, "support", *[p.name for p in parts])
