"""The rare-folding tree cuber: rare values become one symbol, and prefix trees are aggregated top-down into their child trees.

A tree has a level for each dim that it keeps; a node is a distinct prefix with
its support, and equal prefixes are one node.  The child tree that drops the
dim after a prefix shares the levels of that prefix with its parent and merges
the levels below, node by node; branches under infrequent or folded prefixes
are cut from it.  Nothing is sorted by whole rows after the first tree.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ...functions.measures import Partial
from ...plans.lattice import Node, mask_of
from ...spec import CubeSpec
from .. import forest
from ..forest import Placement
from ..kernel import MERGE, Cells, run_kernel
from ..sweep_kernel import cell_fields, checked, roots_of, within


@dataclass
class Level:
    """Nodes in order of (parent, code); ``cut``: a folded value lies on the path."""

    parent: np.ndarray
    code: np.ndarray
    n: np.ndarray
    parts: list[np.ndarray]
    cut: np.ndarray


class TreeCuber:
    """``sizes``: codes of each dim; the code after the last one stands for all its folded values."""

    def __init__(self, d: int, support: int, merges: tuple[str, ...], sizes: tuple[int, ...], limit: int | None, emit: Callable[..., None]):
        self.d, self.support, self.merges, self.sizes, self.limit, self.emit = d, support, merges, sizes, limit, emit

    def level(self, dim: int, parent: np.ndarray, code: np.ndarray, n: np.ndarray, parts: list[np.ndarray], above: np.ndarray) -> tuple[Level, np.ndarray]:
        """Entries with equal parent and code as one node; the node of every entry."""
        key = parent * (self.sizes[dim] + 1) + code
        order = np.argsort(key, kind="stable")
        key = key[order]
        new = np.concatenate([[True], key[1:] != key[:-1]]) if len(key) else np.empty(0, bool)
        first = np.flatnonzero(new)
        node = np.empty(len(key), np.int64)
        node[order] = np.cumsum(new) - 1
        parent, code = np.divmod(key[first], self.sizes[dim] + 1)
        merge = [MERGE[m].reduceat(p[order], first) if len(first) else p for m, p in zip(self.merges, parts, strict=True)]
        return Level(parent, code, np.add.reduceat(n[order], first) if len(first) else n, merge, above[parent] | (code == self.sizes[dim])), node

    def fold(self, codes: list[np.ndarray], n: np.ndarray) -> list[np.ndarray]:
        """Values with less than the support in all these rows become the folded one."""
        return [np.where((np.bincount(c, n, s) < self.support)[c], s, c) for c, s in zip(codes, self.sizes, strict=True)]

    def cube(self, node: Node, codes: list[np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> Iterator[None]:
        """The cells of a root, tree after tree, depth first."""
        codes = self.fold(codes, n)
        lead = np.ones(len(n), bool)
        for dim in node.kept[: node.root + 1]:  # all cells hold these values
            lead &= codes[dim] < self.sizes[dim]
        n, parts = n[lead], [p[lead] for p in parts]
        levels, at, above = [], np.zeros(len(n), np.int64), np.zeros(1, bool)
        for dim in node.kept:
            found, at = self.level(dim, at, codes[dim][lead], n, parts, above)
            levels.append(found)
            above = found.cut
        stack = [(node, lambda: levels)]
        while stack:
            node, make = stack.pop()
            levels = make()
            self.output(node, levels)
            for length in node.slots():
                top = levels[length - 1]
                alive = (top.n >= self.support) & ~top.cut
                if alive.any():
                    stack.append((node.child(length), lambda *a, levels=levels, length=length, alive=alive, node=node: self.child(node, levels, length, alive)))
            yield None

    def output(self, node: Node, levels: list[Level]) -> None:
        for length in range(node.fixed + 1, min(len(levels), self.limit or self.d) + 1):
            own = levels[length - 1]
            at = np.flatnonzero((own.n >= self.support) & ~own.cut)
            if len(at):
                codes, up = {}, at
                for dim, above in zip(reversed(node.kept[:length]), reversed(levels[:length]), strict=True):
                    codes[dim], up = above.code[up], above.parent[up]
                self.emit(mask_of(node.kept[:length], self.d), codes, own.n[at], [p[at] for p in own.parts])

    def child(self, node: Node, levels: list[Level], length: int, alive: np.ndarray) -> list[Level]:
        """The tree without the dim after a prefix of ``length``: the levels above are shared, those below merged."""
        top = levels[length - 1]
        kept = np.flatnonzero(alive)
        out = [*levels[: length - 1], Level(top.parent[kept], top.code[kept], top.n[kept], [p[kept] for p in top.parts], top.cut[kept])]
        number = np.cumsum(alive) - 1
        # entries of the dropped level: the node above that they hang from now
        hang, use = number[levels[length].parent], alive[levels[length].parent]
        for dim, below in zip(node.kept[length + 1 :], levels[length + 1 :], strict=True):
            use = use[below.parent]
            mine = np.flatnonzero(use)
            found, at = self.level(dim, hang[below.parent[mine]], below.code[mine], below.n[mine], [p[mine] for p in below.parts], out[-1].cut)
            hang = np.zeros(len(use), np.int64)
            hang[mine] = at
            out.append(found)
        return out


def folded_tree(df: DataFrame, spec: CubeSpec, parts: list[Partial], how: Placement) -> DataFrame:
    """Placed like the forest; a task folds by the supports in its own rows, which hold every cell's rows whole."""
    checked(parts)
    dims, d, merges = spec.dims, len(spec.dims), tuple(p.merge for p in parts)
    support, limit = spec.min_support, spec.max_dims_in_cell
    placed, more = forest.placed(df, spec, parts, how)
    rows = reduce(DataFrame.unionByName, placed).sortWithinPartitions(*forest.TAGS)

    def work(table: pa.Table, codes: list[np.ndarray], sizes: tuple[int, ...], n: np.ndarray, values: list[np.ndarray], cells: Cells) -> Iterator[None]:
        cuber = TreeCuber(d, support, merges, sizes, limit, cells.add)
        for code, use in roots_of(table):
            yield from cuber.cube(forest.root_node(code, d), [c[use] for c in codes], n[use], [v[use] for v in values])

    cells = run_kernel(rows, dims, [(p.name, p.kind) for p in parts], work, cell_fields(rows, dims, parts), forest.TAGS)
    return cells if more is None else cells.unionByName(within(more, spec))
