"""The sweep and the bottom-up partitioner inside one task, on whole columns.

A relation is a vector of integer keys, mixed-radix over the kept dims in order,
with supports and partial measures.  Sorting the keys puts every prefix in
order; the runs of a prefix come from the runs of the next longer one, so each
level of a chain is one pass over the level before.  Dropping a dim is
arithmetic on the keys.  Where the cardinalities of a partition do not fit in
62 bits together, the same steps run on one column of codes for each dim.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..plans.lattice import Node, mask_of

#: Cells that a task gathers before it hands them on.
FLUSH = 1 << 16
#: Rows of whole groups that a task works on at a time; one larger group is worked on alone.
CHUNK = 1 << 18
MERGE: dict[str, np.ufunc] = {"sum": np.add, "min": np.minimum, "max": np.maximum}


@dataclass
class Relation:
    """Rows of one node over all leading values of a partition; ``sizes`` are the kept dims' code counts."""

    kept: tuple[int, ...]
    sizes: tuple[int, ...]
    key: np.ndarray
    n: np.ndarray
    parts: list[np.ndarray]

    def weight(self, position: int) -> int:
        """Keys are ``prefix * weight(length) + rest`` for every prefix length."""
        out = 1
        for s in self.sizes[position:]:
            out *= s
        return out


@dataclass
class Kernel:
    """One run over one partition.

    ``prune``: rows of infrequent prefixes do not reach children; ``share``:
    prefixes come from one sort; ``fold``: in every relation, values that are
    rarer than the support are folded into one code.
    """

    d: int
    support: int
    merges: tuple[str, ...]
    sizes: tuple[int, ...]
    prune: bool = True
    share: bool = True
    fold: bool = False
    limit: int | None = None
    emit: Callable[..., None] = field(default=lambda *a: None)

    def merged(self, key: np.ndarray, n: np.ndarray, parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
        order = np.argsort(key)
        key = key[order]
        first = self.starts(key)
        return key[first], np.add.reduceat(n[order], first) if len(first) else n, self.reduced([p[order] for p in parts], first)

    @staticmethod
    def starts(key: np.ndarray) -> np.ndarray:
        return np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)

    def reduced(self, parts: list[np.ndarray], first: np.ndarray) -> list[np.ndarray]:
        return [MERGE[m].reduceat(p, first) if len(first) else p for m, p in zip(self.merges, parts, strict=True)]

    def output(self, r: Relation, length: int, key: np.ndarray, n: np.ndarray, parts: list[np.ndarray]) -> None:
        """Emit the frequent cells of a prefix whose keys are ``key``; folded values make no cells."""
        if self.limit is not None and length > self.limit:
            return
        on = n >= self.support
        if not on.all():
            key, n, parts = key[on], n[on], [p[on] for p in parts]
        codes = {}
        for i in range(length - 1, -1, -1):
            key, codes[r.kept[i]] = np.divmod(key, r.sizes[i])
        if self.fold and len(n):
            real = np.ones(len(n), bool)
            for dim, code in codes.items():
                real &= code < self.sizes[dim]
            codes, n, parts = {k: v[real] for k, v in codes.items()}, n[real], [p[real] for p in parts]
        if len(n):
            self.emit(mask_of(r.kept[:length], self.d), codes, n, parts)

    def sweep(self, node: Node, r: Relation) -> Iterator[None]:
        """The operator on one node and, depth first, on its children; ``r`` need not be sorted or merged.

        Yields after every node, when its cells are out.  A child's rows are
        cut from its parent's when its turn comes.
        """
        stack: list[tuple[Node, Callable[[], Relation | None]]] = [(node, lambda: r)]
        while stack:
            node, make = stack.pop()
            r = make()
            if r is None:
                continue
            if self.fold:
                r = self.folded(node, r)
            r.key, r.n, r.parts = self.merged(r.key, r.n, r.parts)
            if not len(r.key) or self.prune and self.support > 1 and r.n.sum() < self.support:
                continue
            slots = set(node.slots())
            key, n, parts, row = r.key, r.n, r.parts, np.arange(len(r.key))
            for length in range(len(r.kept), 0, -1):
                if length < len(r.kept):
                    if self.share:
                        key = key // r.sizes[length]
                        first = self.starts(key)
                        key, n, parts, row = key[first], np.add.reduceat(n, first), self.reduced(parts, first), row[first]
                    else:  # every prefix from the rows again
                        key, n, parts = self.merged(r.key // r.weight(length), r.n, r.parts)
                        row = self.starts(r.key // r.weight(length))
                if length > node.fixed:
                    self.output(r, length, key, n, parts)
                if length in slots and (not self.prune or n.max() >= self.support):
                    stack.append((node.child(length), partial(self.dropped, r, length, row, n)))
                if length <= min(slots, default=node.fixed + 1) and length <= node.fixed + 1:
                    break
            yield None

    def sweep_columns(self, node: Node, columns: list[np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> Iterator[None]:
        """The sweep on code columns of the node's kept dims, whatever their cardinalities; yields after every node."""
        stack = [(node, lambda: (columns, n, parts))]
        while stack:
            node, make = stack.pop()
            columns, n, parts = make()
            k = len(columns)
            if not len(n) or self.prune and n.sum() < self.support:
                continue
            order = np.lexsort(columns[::-1])
            columns, n, parts = [c[order] for c in columns], n[order], [p[order] for p in parts]
            # the first dim in which a row differs from the one before; k if in none
            differs = np.full(len(n), k)
            differs[0] = 0
            for i in range(k - 1, -1, -1):
                differs[1:][columns[i][1:] != columns[i][:-1]] = i
            first = np.flatnonzero(differs < k)
            columns, differs = [c[first] for c in columns], differs[first]
            n, parts = np.add.reduceat(n, first), self.reduced(parts, first)
            slots = set(node.slots())
            for length in range(k, min([*slots, node.fixed + 1]) - 1, -1):
                run = np.flatnonzero(differs < length)
                total = np.add.reduceat(n, run)
                on = total >= self.support
                if length > node.fixed and (self.limit is None or length <= self.limit):
                    real = on.copy()
                    codes = {dim: c[run] for dim, c in zip(node.kept[:length], columns, strict=False)}
                    for dim, c in codes.items():
                        real &= c < self.sizes[dim]  # the fold code makes no cells
                    if real.any():
                        self.emit(mask_of(node.kept[:length], self.d), {i: c[real] for i, c in codes.items()}, total[real], [p[real] for p in self.reduced(parts, run)])
                if length in slots and (not self.prune or on.any()):
                    use = np.repeat(on if self.prune else np.ones(len(run), bool), np.diff(np.append(run, len(n))))
                    stack.append((node.child(length), partial(self.without, length, use, columns, n, parts)))
            yield None

    @staticmethod
    def without(slot: int, use: np.ndarray, columns: list[np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> tuple[list[np.ndarray], np.ndarray, list[np.ndarray]]:
        return [c[use] for i, c in enumerate(columns) if i != slot], n[use], [p[use] for p in parts]

    def dropped(self, r: Relation, slot: int, row: np.ndarray, n: np.ndarray) -> Relation | None:
        """The rows of frequent prefixes of length ``slot`` without the dim after it."""
        key, count, parts = r.key, r.n, r.parts
        if self.prune:
            on = n >= self.support
            if not on.any():
                return None
            if not on.all():
                use = np.repeat(on, np.diff(np.append(row, len(key))))
                key, count, parts = key[use], count[use], [p[use] for p in parts]
        below = r.weight(slot + 1)
        key = key // r.weight(slot) * below + key % below
        return Relation(r.kept[:slot] + r.kept[slot + 1 :], r.sizes[:slot] + r.sizes[slot + 1 :], key, count, parts)

    def folded(self, node: Node, r: Relation) -> Relation:
        """Codes of values that are rarer than the support in this relation become the fold code (the last one)."""
        key, codes = r.key, []
        for s in reversed(r.sizes):
            key, c = np.divmod(key, s)
            codes.append(c)
        codes.reverse()
        drop = np.zeros(len(r.key), bool)
        for i, (c, s) in enumerate(zip(codes, r.sizes, strict=True)):
            rare = np.bincount(c, r.n, s) < self.support
            c[rare[c]] = s - 1
            if i < max(node.fixed, 1):  # all cells below hold this value
                drop |= c == s - 1
        key = np.zeros(len(r.key), np.int64)
        for c, s in zip(codes, r.sizes, strict=True):
            key = key * s + c
        return Relation(r.kept, r.sizes, key[~drop], r.n[~drop], [p[~drop] for p in r.parts])

    def bottom_up(self, tree: int, codes: list[np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> Iterator[None]:
        """Cells from one dim upwards; raw rows are split on every later dim and never merged.  Yields after every split."""
        stack = [((), np.zeros(len(n), np.int64), np.arange(len(n)), (tree,))]
        while stack:
            kept, group, rows, later = stack.pop()
            for k in later:
                key = group * self.sizes[k] + codes[k][rows]
                order = np.argsort(key)
                first = self.starts(key[order])
                mine = rows[order]
                total = np.add.reduceat(n[mine], first) if len(first) else n[:0]
                on = total >= self.support
                dims = (*kept, k)
                if on.any():
                    head = mine[first[on]]
                    if self.limit is None or len(dims) <= self.limit:
                        self.emit(mask_of(dims, self.d), {i: codes[i][head] for i in dims}, total[on], [p[on] for p in self.reduced([p[mine] for p in parts], first)])
                    if k < self.d - 1:
                        size = np.diff(np.append(first, len(mine)))
                        stack.append((dims, np.repeat(np.arange(on.sum()), size[on]), mine[np.repeat(on, size)], tuple(range(k + 1, self.d))))
                yield None


def relation(node: Node, codes: list[np.ndarray], sizes: tuple[int, ...], n: np.ndarray, parts: list[np.ndarray], spare: int) -> Relation:
    """Keys of the node's dims; ``spare`` codes more for each dim (1 where folding needs one)."""
    wide = tuple(sizes[i] + spare for i in node.kept)
    product = 1
    for s in wide:
        product *= s
    if product >= 1 << 62:
        raise OverflowError("codes of this partition need more than 62 bits")
    key = np.zeros(len(n), np.int64)
    for i, s in zip(node.kept, wide, strict=True):
        key = key * s + codes[i]
    return Relation(node.kept, wide, key, n, parts)


class Cells:
    """Gathers emitted cells and turns codes back into values."""

    def __init__(self, dims: list[str], books: list[pa.Array], parts: list[str], schema: pa.Schema):
        self.dims, self.books, self.parts, self.schema = dims, books, parts, schema
        self.held: list[tuple] = []
        self.size = 0

    def add(self, mask: int, codes: dict[int, np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> None:
        self.held.append((mask, codes, n, parts))
        self.size += len(n)

    def flush(self) -> Iterator[pa.RecordBatch]:
        held, self.held, self.size = self.held, [], 0
        if not held:
            return
        columns = [pa.array(np.repeat([h[0] for h in held], [len(h[2]) for h in held]), pa.int64())]
        for i, book in enumerate(self.books):
            code = np.concatenate([h[1].get(i, np.full(len(h[2]), -1)) for h in held])
            columns.append(book.take(pa.array(code, mask=code < 0)))
        columns.append(pa.array(np.concatenate([h[2] for h in held]), pa.int64()))
        for j in range(len(self.parts)):
            columns.append(pa.array(np.concatenate([h[3][j] for h in held])))
        table = pa.Table.from_arrays([c.cast(f.type) for c, f in zip(columns, self.schema, strict=True)], schema=self.schema)
        yield from table.to_batches(max_chunksize=FLUSH)


def coded(table: pa.Table, dims: list[str]) -> tuple[list[np.ndarray], list[pa.Array]]:
    """Codes of this partition's values and their dictionaries; null has a code of its own."""
    codes, books = [], []
    for c in dims:
        column = table[c].combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = column.chunk(0) if column.num_chunks else pa.array([], table[c].type)
        found = pc.dictionary_encode(column, null_encoding="encode")
        codes.append(found.indices.to_numpy(zero_copy_only=False).astype(np.int64))
        books.append(found.dictionary)
    return codes, books


def whole_groups(batches: Iterator[pa.RecordBatch], tags: Sequence[str], chunk: int) -> Iterator[pa.Table]:
    """Batches sorted by ``tags`` as tables of whole groups, about ``chunk`` rows each; without tags one table of all."""
    held: list[pa.RecordBatch] = []
    size, last = 0, None
    for batch in batches:
        if not len(batch):
            continue
        columns = [batch.column(t).to_numpy() for t in tags]
        if tags and held and size >= chunk:
            ends = np.zeros(len(batch), bool)
            for c, before in zip(columns, last, strict=True):
                ends[0] |= c[0] != before
                ends[1:] |= c[1:] != c[:-1]
            if ends.any():
                cut = int(ends.argmax())
                ready = [pa.Table.from_batches([*held, batch.slice(0, cut)] if cut else held)]
                held, size, batch = [], 0, batch.slice(cut)
                yield ready.pop()  # nothing here holds on to its columns
        held.append(batch)
        size += len(batch)
        last = [c[-1] for c in columns]
    if held:
        ready, held = [pa.Table.from_batches(held)], []
        yield ready.pop()


def run_kernel(placed: DataFrame, dims: tuple[str, ...], parts: list[tuple[str, str]], work: Callable, fields: T.StructType, tags: Sequence[str] = (), chunk: int = CHUNK) -> DataFrame:
    """``work(table, codes, sizes, n, parts, cells)`` on chunks of ``placed``, as a generator of times to flush.

    Partitions that are sorted by ``tags`` are worked on by whole groups, so a
    task holds a chunk or one group, not its partition.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    names, states, tags = list(dims), [p for p, _ in parts], tuple(tags)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = to_arrow_schema(fields)
        for table in whole_groups(batches, tags, chunk):
            codes, books = coded(table, names)
            cells = Cells(names, books, states, schema)
            n = table["n"].to_numpy()
            values = [table[p].to_numpy() for p in states]
            table = table.select(tags)  # the columns have been coded
            for _ in work(table, codes, tuple(max(1, len(b)) for b in books), n, values, cells):
                if cells.size >= FLUSH:
                    yield from cells.flush()
            yield from cells.flush()

    return placed.mapInArrow(run, fields)
