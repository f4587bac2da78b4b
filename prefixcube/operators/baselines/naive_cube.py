"""The declarative cube with a support filter."""

from __future__ import annotations

import math
from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ...functions.measures import direct
from ...spec import CubeSpec
from ..order import cardinalities

#: Combinations of dim values, "rolled up" included, that are few enough to be merged where the rows lie.
FEW = 1 << 20


def naive_cube(df: DataFrame, spec: CubeSpec, few: int = FEW) -> DataFrame:
    """All 2**d groupings of the raw rows, then the support; it alone takes holistic measures too.

    While the dims have more than ``few`` combinations, the raw rows are placed
    by the dim with most values, and all groupings that hold it are made where
    they arrive: what travels is every row once, not once for each grouping.
    """
    support = F.count(F.lit(1)) if spec.weight is None else F.coalesce(F.sum(F.col(spec.weight).cast("bigint")), F.lit(0))
    # the groupings would see nulls of rolled-up dims in measures of the same column, so measures read copies
    taken = {c: f"_in_{c}" for c in [*(m.column for m in spec.measures), spec.weight] if c in spec.dims}
    for c, copy in taken.items():
        df = df.withColumn(copy, F.col(c))
    if spec.weight in taken:
        support = F.coalesce(F.sum(F.col(taken[spec.weight]).cast("bigint")), F.lit(0))
    measures = [direct(replace(m, column=taken.get(m.column, m.column))) for m in spec.measures]
    d, whole = len(spec.dims), (1 << len(spec.dims)) - 1
    bit = {c: 1 << (d - 1 - i) for i, c in enumerate(spec.dims)}
    types, size = dict(df.dtypes), cardinalities(df, spec.dims)
    rest, found = sorted(spec.dims, key=lambda c: -size[c]), []

    def kept(cells: DataFrame, cuboid: Column) -> DataFrame:
        cells = cells.withColumn("cuboid", cuboid).where(F.col("support") >= spec.min_support)
        if not spec.include_apex:
            cells = cells.where(F.col("cuboid") < whole)
        if spec.max_dims_in_cell is not None:
            cells = cells.where(F.lit(d) - F.bit_count("cuboid") <= spec.max_dims_in_cell)
        columns = [(F.col(c) if c in cells.columns else F.lit(None).cast(types[c])).alias(c) for c in spec.dims]
        return cells.select("cuboid", *columns, "support", *[m.name for m in spec.measures])

    while rest and math.prod(size[c] + 1 for c in rest) > few:
        lead, rest = rest[0], rest[1:]
        masks = [sum(bit[c] for j, c in enumerate(rest) if k >> j & 1) for k in range(1 << len(rest))]
        # a partition's groupings take the more room the more there are
        n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) * max(1, len(masks) // 4)
        placed = df.repartition(n, lead)
        copies = placed.withColumn("_mask", F.explode(F.array(*[F.lit(m).cast("bigint") for m in masks])))
        copies = copies.withColumns({c: F.when(F.col("_mask").bitwiseAND(F.lit(bit[c])) == 0, F.col(c)) for c in rest})
        cells = copies.groupBy(lead, "_mask", *rest).agg(support.alias("support"), *measures)
        gone = whole - sum(bit[c] for c in (lead, *rest))
        found.append(kept(cells, F.col("_mask") + F.lit(gone).cast("bigint")))
    if rest:
        cells = df.cube(*rest).agg(F.grouping_id().alias("_mask"), support.alias("support"), *measures)
        cuboid = F.lit(whole - sum(bit[c] for c in rest)).cast("bigint")
        for j, c in enumerate(rest):
            cuboid = cuboid + F.when(F.col("_mask").bitwiseAND(F.lit(1 << (len(rest) - 1 - j))) != 0, F.lit(bit[c]).cast("bigint")).otherwise(F.lit(0).cast("bigint"))
    else:
        cells, cuboid = df.agg(support.alias("support"), *measures), F.lit(whole).cast("bigint")
    found.append(kept(cells, cuboid))
    return reduce(DataFrame.unionByName, found)
