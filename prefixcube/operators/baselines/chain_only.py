"""Chains that share sorts, without pruning of inputs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.measures import Partial, merged
from ...plans.lattice import mask_of, sized_chains
from ...spec import CubeSpec
from .. import sweep_kernel
from ..base import base_cuboid
from ..forest import Placement
from ..order import cardinalities


def chain_only(df: DataFrame, spec: CubeSpec, parts: list[Partial], how: Placement, cover: str = "forest") -> DataFrame:
    """Full-cube work for any support; the support is tested where cells leave.

    ``cover='forest'``: the sweep's own chains with the child predicate off,
    which isolates the gain of pruning.  ``cover='min_chains'``: the fewest
    chains that cover the lattice, chosen by estimated sizes, each one aggregate
    at its finest group-by and a roll-up of it.
    """
    if cover == "forest":
        return sweep_kernel.sweep_cells(df, spec, parts, how, prune=False)
    if cover != "min_chains":
        raise ValueError("cover is forest or min_chains")
    dims, min_support, limit = spec.dims, spec.min_support, spec.max_dims_in_cell
    base, size = base_cuboid(df, spec), cardinalities(df, dims)
    d, types, found = len(dims), dict(base.dtypes), []
    for chain in sized_chains([size[c] for c in dims], base.count()):
        finest = [dims[i] for i in chain[-1]]
        level = base.groupBy(*finest).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])
        for kept in reversed(chain):
            names = [dims[i] for i in kept]
            if len(names) < len(finest):
                level = level.groupBy(*names).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])
            if limit is None or len(names) <= limit:
                found.append(
                    level.where(F.col("n") >= min_support).select(
                        F.lit(mask_of(kept, d)).cast("bigint").alias("cuboid"),
                        *[(F.col(c) if c in names else F.lit(None).cast(types[c])).alias(c) for c in dims],
                        F.col("n").alias("support"),
                        *[p.name for p in parts],
                    )
                )
    return reduce(DataFrame.unionByName, found)
