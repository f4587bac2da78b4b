"""The task-tree cuber: subtrees of the lattice as tasks, each over a copy of the base.

Each task cuts its rows by its prefix dims from the bottom up, dropping
infrequent parts, and aggregates what is left to its first group-by.  From
there it goes top-down: every other group-by of the subtree is made from the
smallest one with a dim more, unpruned.  Tasks whose group-bys have the same
first dim share the rows of that dim's suffix relation, placed by its values,
and work on them some whole values at a time, so no task needs a copy of the
base.  The uneven subtrees limit its scaling; ``balance`` measures show it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ...functions.measures import Partial
from ...plans.lattice import mask_of, subtrees
from ...spec import CubeSpec
from .. import forest
from ..forest import Placement
from ..kernel import CHUNK, MERGE, Cells, run_kernel
from ..sweep_kernel import cell_fields, checked, roots_of, within

#: Rows of whole prefixes that a task of the tree works on at a time.
SLICE = 1 << 16
#: Code columns, supports and partials of a group-by.
Group = tuple[list[np.ndarray], np.ndarray, list[np.ndarray]]


def sorting(columns: list[np.ndarray], rows: int) -> tuple[np.ndarray, np.ndarray]:
    """An order of the rows that puts equal ones together, and where in it each distinct row begins."""
    key, room = np.zeros(rows, np.int64), 1
    for c in columns:
        room *= int(c.max()) + 1
        if room >= 1 << 62:
            break
        key = key * (int(c.max()) + 1) + c
    if room < 1 << 62:
        order = np.argsort(key)
        columns = [key]
    else:
        order = np.lexsort(columns[::-1])
    new = np.zeros(rows, bool)
    new[0] = True
    for c in columns:
        c = c[order]
        new[1:] |= c[1:] != c[:-1]
    return order, np.flatnonzero(new)


def aggregated(columns: list[np.ndarray], n: np.ndarray, parts: list[np.ndarray], merges: tuple[str, ...]) -> Group:
    """Equal rows as one."""
    if not len(n):
        return columns, n, parts
    order, first = sorting(columns, len(n))
    return [c[order[first]] for c in columns], np.add.reduceat(n[order], first), [MERGE[m].reduceat(p[order], first) for m, p in zip(merges, parts, strict=True)]


def subtree_cells(prefix: tuple[int, ...], free: tuple[int, ...], group: Group, merges: tuple[str, ...], support: int, emit: Callable[[tuple[int, ...], Group], None]) -> Iterator[None]:
    """All group-bys of the prefix and some of the free dims; ``group`` has the columns of both, merged."""
    p = len(prefix)
    level = {free: group}
    for size in range(len(free), -1, -1):
        for kept, (columns, n, parts) in level.items():
            on = n >= support
            if prefix + kept and on.any():
                emit(prefix + kept, ([c[on] for c in columns], n[on], [x[on] for x in parts]))
            yield None
        below = {}
        for kept in combinations(free, size - 1) if size else ():
            wider = [w for w in level if set(kept) < set(w)]
            w = min(wider, key=lambda w: len(level[w][1]))
            columns, n, parts = level[w]
            below[kept] = aggregated([*columns[:p], *[c for dim, c in zip(w, columns[p:], strict=True) if dim in kept]], n, parts, merges)
        level = below


def tasks_of(kept: tuple[int, ...], pinned: int, d: int, num_tasks: int) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
    """(prefix, free dims) of the tasks that have group-bys in a root, as far as they are in it.

    A root's group-bys hold its pinned dims and the leading one, and any of the dims after it.
    """
    held, rest = kept[: pinned + 1], kept[pinned + 1 :]
    found = []
    for prefix, first in subtrees(d, num_tasks):
        if {i for i in held if i < first} <= set(prefix) <= {*held, *rest}:
            found.append((tuple(sorted({*held, *prefix})), tuple(i for i in rest if i >= first)))
    return found


def slices(prefix: list[np.ndarray], n: np.ndarray, min_support: int, chunk: int) -> Iterator[np.ndarray]:
    """Rows of frequent prefixes, about ``chunk`` rows of whole prefixes at a time."""
    use = np.arange(len(n))
    for length in range(1, len(prefix) + 1):
        # bottom-up: a prefix is tested before it is made longer
        if not len(use):
            return
        order, first = sorting([c[use] for c in prefix[:length]], len(use))
        size = np.diff(np.append(first, len(use)))
        on = np.repeat(np.add.reduceat(n[use[order]], first) >= min_support, size)
        use = use[order[on]]
    if not len(use):
        return
    new = np.ones(len(use), bool)
    new[1:] = reduce(np.logical_or, [c[use[1:]] != c[use[:-1]] for c in prefix])
    ends = np.append(np.flatnonzero(new)[1:], len(use))
    start = 0
    while start < len(use):
        end = int(ends[min(np.searchsorted(ends, start + chunk), len(ends) - 1)])
        yield use[start:end]
        start = end


def task_tree(df: DataFrame, spec: CubeSpec, parts: list[Partial], how: Placement, num_tasks: int, chunk: int = CHUNK, most: int = SLICE) -> DataFrame:
    checked(parts)
    dims, d, merges = spec.dims, len(spec.dims), tuple(p.merge for p in parts)
    support, limit = spec.min_support, spec.max_dims_in_cell
    placed, more = forest.placed(df, spec, parts, how)
    rows = reduce(DataFrame.unionByName, placed).sortWithinPartitions(*forest.TAGS)

    def work(table: pa.Table, codes: list[np.ndarray], sizes: tuple[int, ...], n: np.ndarray, values: list[np.ndarray], cells: Cells) -> Iterator[None]:
        def emit(kept: tuple[int, ...], found: Group) -> None:
            if limit is None or len(kept) <= limit:
                cells.add(mask_of(kept, d), dict(zip(kept, found[0], strict=True)), found[1], found[2])

        for code, own in roots_of(table):
            root = forest.root_node(code, d)
            for prefix, free in tasks_of(root.kept, root.root, d, num_tasks):
                for part in slices([codes[i][own] for i in prefix], n[own], support, most):
                    use = own[part]
                    start = aggregated([codes[i][use] for i in prefix + free], n[use], [v[use] for v in values], merges)
                    yield from subtree_cells(prefix, free, start, merges, support, emit)

    cells = run_kernel(rows, dims, [(p.name, p.kind) for p in parts], work, cell_fields(rows, dims, parts), forest.TAGS, chunk)
    return cells if more is None else cells.unionByName(within(more, spec))
