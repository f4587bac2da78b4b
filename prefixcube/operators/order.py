"""The order of dims."""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import CubeSpec


def cardinalities(df: DataFrame, dims: tuple[str, ...], exact: bool = False) -> dict[str, int]:
    """Distinct values of every dim in one pass; null is one more value. d numbers come to the driver."""
    count = F.countDistinct if exact else F.approx_count_distinct
    row = df.agg(*[(count(F.col(c)) + F.max(F.col(c).isNull().cast("int"))).alias(f"c{i}") for i, c in enumerate(dims)]).first()
    return {c: int(row[f"c{i}"] or 0) for i, c in enumerate(dims)}


@dataclass(frozen=True)
class Statistics:
    """rows; values of each dim (estimated); of each dim the hashes and supports of its most frequent values (estimated)."""

    rows: int
    sizes: dict[str, int]
    frequent: dict[str, tuple[tuple[int, int], ...]]


#: Values of a dim that a sketch follows, at least; its error is about 3.5 / this of all rows.
TRACKED = 10_000


def statistics(df: DataFrame, dims: tuple[str, ...], most: int) -> Statistics:
    """Sizes and the ``most`` most frequent values of all dims, by sketches in one pass; at most d * most pairs come to the driver."""
    tracked = min(1_000_000, max(TRACKED, 8 * most))
    asked = [F.count(F.lit(1)).alias("rows")]
    for i, c in enumerate(dims):
        asked += [F.approx_count_distinct(F.col(c)).alias(f"c{i}"), F.max(F.col(c).isNull().cast("int")).alias(f"z{i}")]
        asked.append(F.call_function("approx_top_k", F.xxhash64(F.col(c)), F.lit(min(most, tracked)), F.lit(tracked)).alias(f"t{i}"))
    row = df.agg(*asked).first()
    sizes = {c: int((row[f"c{i}"] or 0) + (row[f"z{i}"] or 0)) for i, c in enumerate(dims)}
    return Statistics(row["rows"], sizes, {c: tuple((t[0], t[1]) for t in row[f"t{i}"] or ()) for i, c in enumerate(dims)})


def order_dims(df: DataFrame, spec: CubeSpec, exact: bool = False, seen: Statistics | None = None) -> tuple[str, ...]:
    """The dims in the order that the spec asks for; equal cardinalities keep the given order."""
    if spec.order == "given" or len(spec.dims) == 1:
        return spec.dims
    if spec.order.startswith("random"):
        dims = list(spec.dims)
        random.Random(spec.order.partition(":")[2]).shuffle(dims)
        return tuple(dims)
    if spec.order not in ("cardinality_desc", "cardinality_asc"):
        raise ValueError(f"unknown order {spec.order!r}")
    size = seen.sizes if seen else cardinalities(df, spec.dims, exact)
    sign = -1 if spec.order == "cardinality_desc" else 1
    return tuple(sorted(spec.dims, key=lambda c: sign * size[c]))
