"""The sweep as one placement and one Arrow stage."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.measures import Partial
from ..plans.lattice import Node
from ..spec import CubeSpec
from . import forest
from .forest import Placement, root_node
from .kernel import CHUNK, Cells, Kernel, relation, run_kernel


def cell_fields(rows: DataFrame, dims: tuple[str, ...], parts: list[Partial]) -> T.StructType:
    """cuboid, dims, support, partials."""
    named = {f.name: f.dataType for f in rows.schema.fields}
    return T.StructType(
        [T.StructField("cuboid", T.LongType()), *[T.StructField(c, named[c]) for c in dims], T.StructField("support", T.LongType()), *[T.StructField(p.name, named[p.name]) for p in parts]]
    )


def checked(parts: list[Partial]) -> None:
    if any(p.merge == "sketch" for p in parts):
        raise ValueError("sketches are binary; use strategy='level' or naive_cube for them")


def sweep_node_rows(kernel: Kernel, node: Node, codes: list[np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> Iterator[None]:
    """Sweep the rows of one root, on keys if the codes fit in one, else on columns."""
    try:
        r = relation(node, codes, kernel.sizes, n, parts, int(kernel.fold))
    except OverflowError:
        yield from kernel.sweep_columns(node, [codes[i] for i in node.kept], n, parts)
    else:
        yield from kernel.sweep(node, r)


def roots_of(table: pa.Table) -> Iterator[tuple[int, np.ndarray]]:
    """(root, its rows) of a chunk."""
    root = table["root"].to_numpy()
    for code in np.unique(root).tolist():
        yield code, np.flatnonzero(root == code)


def kernel_cells(placed: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int, prune: bool = True, share: bool = True, fold: bool = False, limit: int | None = None, chunk: int = CHUNK) -> DataFrame:
    """The cells of placed rows, in internal form."""
    checked(parts)
    d, merges = len(dims), tuple(p.merge for p in parts)

    def work(table: pa.Table, codes: list[np.ndarray], sizes: tuple[int, ...], n: np.ndarray, values: list[np.ndarray], cells: Cells) -> Iterator[None]:
        kernel = Kernel(d, min_support, merges, sizes, prune, share, fold, limit, cells.add)
        for code, use in roots_of(table):
            yield from sweep_node_rows(kernel, root_node(code, d), [c[use] for c in codes], n[use], [v[use] for v in values])

    return run_kernel(placed.sortWithinPartitions(*forest.TAGS), dims, [(p.name, p.kind) for p in parts], work, cell_fields(placed, dims, parts), forest.TAGS, chunk)


def sweep_cells(df: DataFrame, spec: CubeSpec, parts: list[Partial], how: Placement, prune: bool = True, share: bool = True, fold: bool = False) -> DataFrame:
    """All cells of the forest in internal form."""
    checked(parts)
    rows, more = forest.placed(df, spec, parts, how)
    cells = kernel_cells(reduce(DataFrame.unionByName, rows), spec.dims, parts, spec.min_support, prune, share, fold, spec.max_dims_in_cell)
    return cells if more is None else cells.unionByName(within(more, spec))


def within(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """The cells of at most ``max_dims_in_cell`` dims."""
    limit = spec.max_dims_in_cell
    return cells if limit is None else cells.where(F.lit(len(spec.dims)) - F.bit_count("cuboid") <= limit)
