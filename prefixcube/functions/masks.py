"""Grouping masks as column expressions and SQL functions."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def level(mask: Column, d: int) -> Column:
    """How many dims a cell of this mask has."""
    return F.lit(d) - F.bit_count(mask)


def keeps(mask: Column, dim: int, d: int) -> Column:
    """Is the dim kept."""
    return mask.bitwiseAND(F.lit(1 << (d - 1 - dim))) == 0


def dim_names(mask: Column, dims: tuple[str, ...]) -> Column:
    """The kept dims as text, e.g. ``a,c``; the apex is empty."""
    return F.concat_ws(",", *[F.when(keeps(mask, i, len(dims)), F.lit(n)) for i, n in enumerate(dims)])


def cell_map(mask: Column, dims: tuple[str, ...]) -> Column:
    """A cell as a map from kept dim to its value as text."""
    pairs = F.array(*[F.struct(F.lit(n).alias("k"), F.coalesce(F.col(n).cast("string"), F.lit("null")).alias("v"), keeps(mask, i, len(dims)).alias("on")) for i, n in enumerate(dims)])
    on = F.filter(pairs, lambda x: x["on"])
    return F.map_from_arrays(F.transform(on, lambda x: x["k"]), F.transform(on, lambda x: x["v"]))


def register(spark: SparkSession, dims: tuple[str, ...]) -> None:
    """SQL function mask_to_dims(mask) for a cube of these dims."""
    parts = ", ".join(f"CASE WHEN (mask & {1 << (len(dims) - 1 - i)}) = 0 THEN '{n}' END" for i, n in enumerate(dims))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION mask_to_dims(mask BIGINT) RETURNS STRING RETURN concat_ws(',', {parts})")
