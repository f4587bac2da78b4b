"""The sweep operator on one node as a DataFrame, and the whole recursion as one plan.

This is the form to read and to inspect; its plan has a part for each of the
2**(d - 1) calls, so it is meant for few dims.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.measures import Partial, merged
from ..plans.lattice import Node, mask_of, root
from .forest import suffix_relations

MOST_DIMS = 7


def sweep_operator(rows: DataFrame, node: Node, dims: tuple[str, ...], parts: list[Partial], min_support: int, prune: bool = True, types: dict[str, str] | None = None) -> tuple[list[DataFrame], dict[int, DataFrame]]:
    """(cells of each prefix longer than the fixed one, child rows by slot).

    ``rows`` has the node's kept dims, n and partials, merged; ``types`` has the
    types of dims that it has lost.  Each prefix is
    aggregated from the next longer one; each child from rows whose prefix is
    frequent.
    """
    d = len(dims)
    names = [dims[i] for i in node.kept]
    types = {c: types.get(c, "int") if types else "int" for c in dims} | dict(rows.dtypes)
    cells, level = [], rows
    for length in range(len(names), node.fixed, -1):
        if length < len(names):
            level = level.groupBy(*names[:length]).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])
        keep = set(names[:length])
        cells.append(
            level.where(F.col("n") >= min_support).select(
                F.lit(mask_of(node.kept[:length], d)).cast("bigint").alias("cuboid"),
                *[(F.col(c) if c in keep else F.lit(None).cast(types[c])).alias(c) for c in dims],
                F.col("n").alias("support"),
                *[p.name for p in parts],
            )
        )
    children = {}
    for slot in node.slots():
        frequent = rows
        if prune:
            frequent = rows.withColumn("_s", F.sum("n").over(Window.partitionBy(*names[:slot]))).where(F.col("_s") >= min_support).drop("_s")
        children[slot] = frequent.groupBy(*names[:slot], *names[slot + 1 :]).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])
    return cells, children


def sweep_cells(base: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, prune: bool = True) -> DataFrame:
    """The forest as one plan."""
    if len(dims) > MOST_DIMS:
        raise ValueError(f"the node strategy plans every call on its own; use level or kernel beyond {MOST_DIMS} dims")
    types = dict(base.dtypes)
    found: list[DataFrame] = []
    for j, rows in enumerate(suffix_relations(base, dims, parts)):
        stack = [(root(j, len(dims)), rows)]
        while stack:
            node, rows_ = stack.pop()
            cells, children = sweep_operator(rows_, node, dims, parts, min_support, prune, types)
            found += cells
            stack += [(node.child(slot), child) for slot, child in children.items()]
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out
