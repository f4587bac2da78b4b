"""The sweep over whole-number dims, a row packed into one number.

Where all dims are whole numbers of short ranges, a row is one mixed-radix
number and no dictionary is needed: what travels is (group, key, n), once, many
rows of a group as one string of bytes.  A task
sweeps the groups (the rows of one leading value of a tree) by counting: the
supports of a prefix length are one count over a short range of numbers, the
shorter prefixes come from it, and only rows of frequent prefixes are looked at
for longer ones.  Rows are sorted only where the range is too wide to count.
Where few cells of many dims can be frequent, a node's rows are counted in one
table for each choice of as many dims as make a table of about their number;
the cells of fewer dims are sums of these, and only the rows of frequent cells
are looked at for more dims.
A group beyond the budget is counted in this way if its rows, held as codes,
and a table fit; else it is split in the task's own temp folder, by its next
dims one after another, until its parts do.
"""

from __future__ import annotations

import os
import tempfile
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace
from functools import partial
from itertools import groupby, pairwise
from math import prod

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.lattice import Node, mask_of, root
from ..spec import CubeSpec
from .kernel import FLUSH, Cells, Kernel, Relation

WHOLE = ("tinyint", "smallint", "int", "bigint")
#: Values from the least to the greatest of a dim, at most.
WIDEST = 1 << 16
#: Smaller tables are not worth the pass over their bounds.
LEAST_ROWS = 1 << 15
#: Rows of whole groups that a task works on at a time where no budget is given; a larger group is split.
HELD = 1 << 22
#: Packed rows that are merged at a time before they travel.
PACKED = 1 << 20
#: Packed rows of one group that travel as one row of bytes, at most: 10,000 of these, Spark's Arrow batch, are 20 MB.
PIECE = 1 << 8
#: Rows from which on a look at some of them decides whether sorting would merge many.
LOOK = 1 << 16
#: Rows up to which all are looked at.
SURE = 1 << 10
#: Bytes that a row takes, at most, where it is packed or handed on to a part of its group.
STREAMED = 80
#: Rows for each number of a range from which on a count merges them.
SAVED = 2
#: Tables whose coded rows stay on the executors' disks; those of older ones are let go.
KEPT = 4
_kept: list[DataFrame] = []
#: Cells of a node's table of counts for each of its rows, at most.
TABLED = 4
#: Rows below which a node is not covered by tables of some of its dims.
COVERED = 256
#: Rows of a group that are held as codes for each row that may be swept, at most.
CODED = 8
#: Rows of a value, on average, from which on the rows of a node are taken apart by a dim, so that its tables stay near in memory.
APART = 1 << 12


@dataclass(frozen=True)
class Packing:
    """rows; of each dim the least value, the codes (a code more for null) and whether null occurs; the rows as ``coded``."""

    rows: int
    least: dict[str, int]
    sizes: dict[str, int]
    nulls: dict[str, bool]
    coded: DataFrame | None = None

    def place(self, c: str) -> int:
        return list(self.sizes).index(c)

    def book(self, c: str) -> pa.Array:
        values = [self.least[c] + i for i in range(self.sizes[c])]
        return pa.array([*values[:-1], None] if self.nulls[c] else values, pa.int64())


def packing(df: DataFrame, spec: CubeSpec) -> Packing | None:
    """How rows are packed; None where they cannot be, or are few."""
    types = dict(df.dtypes)
    if spec.measures or spec.weight is not None or any(types[c] not in WHOLE for c in spec.dims):
        return None
    rows = coded(df, spec.dims).persist(StorageLevel.DISK_ONLY)
    asked = [F.sum("rows").alias("rows")]
    for i in range(len(spec.dims)):
        asked += [F.min(f"a{i}").alias(f"a{i}"), F.max(f"z{i}").alias(f"z{i}"), F.max(f"n{i}").alias(f"n{i}")]
    row = rows.agg(*asked).first()
    if (row["rows"] or 0) < LEAST_ROWS:
        rows.unpersist()
        return None
    least, sizes, nulls = {}, {}, {}
    for i, c in enumerate(spec.dims):
        least[c], nulls[c] = row[f"a{i}"] or 0, bool(row[f"n{i}"])
        sizes[c] = (0 if row[f"a{i}"] is None else row[f"z{i}"] - row[f"a{i}"] + 1) + nulls[c]
    if max(sizes.values()) > WIDEST or prod(sizes.values()) >= 1 << 62:
        rows.unpersist()
        return None
    _kept.append(rows)
    while len(_kept) > KEPT:
        _kept.pop(0).unpersist()
    return Packing(row["rows"], least, sizes, nulls, rows)


def coded(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """rows; of each dim the least and greatest value, whether null occurs, and the differences from the least (null: one more than the greatest), ``PIECE`` rows at a time.

    The dims are computed once: their bounds and the packed rows both come from here.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            starts = np.arange(0, len(batch), PIECE)
            if not len(starts):
                continue
            ends = np.append(starts[1:], len(batch))
            at = pa.py_buffer((np.append(starts, len(batch)) * 2).astype(np.int32))
            out = {"rows": pa.array(ends - starts)}
            for i, column in enumerate(batch.columns):
                column = column.cast(pa.int64())
                found = pc.min_max(column)
                low, high = found["min"].as_py(), found["max"].as_py()
                wide = low is not None and high - low >= WIDEST  # no rows are packed then
                code = np.zeros(len(batch), np.uint16)
                if low is not None and not wide:
                    code = (column.fill_null(high + 1 if high - low + 1 < WIDEST else high).to_numpy(zero_copy_only=False) - low).astype(np.uint16)
                out |= {f"a{i}": pa.array([low] * len(starts), pa.int64()), f"z{i}": pa.array([high] * len(starts), pa.int64()), f"n{i}": pa.array([column.null_count > 0] * len(starts))}
                out[f"c{i}"] = pa.BinaryArray.from_buffers(pa.binary(), len(starts), [None, at, pa.py_buffer(code)])
            yield pa.RecordBatch.from_pydict(out)

    return df.select(*dims).mapInArrow(run, "rows long, " + ", ".join(f"a{i} long, z{i} long, n{i} boolean, c{i} binary" for i in range(len(dims))))


def budget_rows(memory_mb: float, d: int) -> int:
    """Rows that a task can hold: a key and a support for each level of the sweep, and what a count takes."""
    return max(1, int(memory_mb * 2**20) // (16 * d + 64))


def streamed_rows(most: int, d: int) -> int:
    """Rows that are packed or handed on at a time, in the bytes that the sweep of ``most`` takes."""
    return max(1, most * (16 * d + 64) // STREAMED)


def trees(key: np.ndarray, sizes: tuple[int, ...]) -> Iterator[tuple[int, np.ndarray, np.ndarray | None]]:
    """(tree, its keys, supports; None: 1 each) of packed rows, each made from the tree before and merged where that saves much."""
    n = None
    for j in range(len(sizes)):
        below = prod(sizes[j:])
        if j:
            key = key % below
        if below <= 2 * len(key):
            n = added(key, n, below)
            key = np.flatnonzero(n)
            n = n[key]
        elif repeats(key):
            key, n = sorted_runs(key, n)
        yield j, key, n


def pieces(g: np.ndarray, key: np.ndarray, n: np.ndarray | None) -> Iterator[pa.RecordBatch]:
    """(g, keys, supports) of rows in order of g, ``PIECE`` rows of a group as two strings of bytes at most; no supports where all are 1."""
    starts = Kernel.starts(g)
    place = np.arange(len(g)) - np.repeat(starts, np.diff(np.append(starts, len(g))))
    starts = np.flatnonzero(place % PIECE == 0)
    at = pa.py_buffer((np.append(starts, len(g)) * 8).astype(np.int32))
    keys = pa.BinaryArray.from_buffers(pa.binary(), len(starts), [None, at, pa.py_buffer(np.ascontiguousarray(key))])
    supports = pa.nulls(len(starts), pa.binary()) if n is None else pa.BinaryArray.from_buffers(pa.binary(), len(starts), [None, at, pa.py_buffer(np.ascontiguousarray(n))])
    batch = pa.RecordBatch.from_arrays([pa.array(g[starts]), keys, supports], ["g", "key", "n"])
    for first in range(0, len(starts), FLUSH):
        yield batch.slice(first, FLUSH)


def opened(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray | None]]:
    """(g, keys, supports or None) of each run of pieces with one g and with or without supports."""

    def numbers(column: pa.BinaryArray) -> tuple[np.ndarray, np.ndarray]:
        _, offsets, data = column.buffers()
        at = np.frombuffer(offsets, np.int32)[column.offset : column.offset + len(column) + 1] // 8
        return (np.frombuffer(data, np.int64, int(at[-1])) if data is not None else np.empty(0, np.int64)), at

    g, alone = batch.column(0).to_numpy(), batch.column(2).is_null().to_numpy(zero_copy_only=False)
    (keys, at), (supports, support_at) = numbers(batch.column(1)), numbers(batch.column(2))
    edges = [0, *(np.flatnonzero((g[1:] != g[:-1]) | (alone[1:] != alone[:-1])) + 1).tolist(), len(g)]
    for first, end in zip(edges, edges[1:], strict=False):
        yield int(g[first]), keys[at[first] : at[end]], None if alone[first] else supports[support_at[first] : support_at[end]]


def travelled(df: DataFrame, dims: tuple[str, ...], pack: Packing, num_partitions: int, most: int) -> DataFrame:
    """``pieces`` of every group (tree and leading value), all in one partition and together.

    Rows are packed in Python: as one SQL expression, keys make a method that is
    too long for the JVM to compile.  They are merged, ``PACKED`` or ``most``
    rows at a time, before their one exchange.  The JVM moves pieces, not rows.
    """
    sizes, least, nulls = tuple(pack.sizes[c] for c in dims), [pack.least[c] for c in dims], [pack.nulls[c] for c in dims]
    most = min(PACKED, streamed_rows(most, len(dims)))

    def packed(held: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        key = np.concatenate(held)
        held.clear()
        for j, k, n in trees(key, sizes):
            if n is None:
                k = np.sort(k)
            elif n.max() == 1:
                n = None
            g = k // prod(sizes[j + 1 :])
            g += j * WIDEST
            yield from pieces(g, k, n)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            counts = batch.column(0).to_numpy()
            key = np.zeros(int(counts.sum()), np.int64)
            for i, (low, s, null) in enumerate(zip(least, sizes, nulls, strict=True)):
                own, high, some, codes = batch.columns[1 + 4 * i : 5 + 4 * i]
                _, offsets, data = codes.buffers()
                first = np.frombuffer(offsets, np.int32)[codes.offset] // 2
                code = np.frombuffer(data, np.uint16, len(key), 2 * int(first)).astype(np.int64)
                up = own.fill_null(low).to_numpy(zero_copy_only=False) - low
                code += np.repeat(up, counts)
                if null and pc.any(some).as_py():  # the last code
                    top = np.where(own.is_null().to_numpy(zero_copy_only=False), -1, high.fill_null(low).to_numpy(zero_copy_only=False) - low)
                    code[(code > np.repeat(top, counts)) & np.repeat(some.to_numpy(zero_copy_only=False), counts)] = s - 1
                key *= s
                key += code
            for at in range(0, len(key), most):
                held.append(key[at : at + most])
                size += len(held[-1])
                if size >= most:
                    yield from packed(held)
                    size = 0
        if size:
            yield from packed(held)

    columns = [f"{x}{i}" for i in (pack.place(c) for c in dims) for x in "aznc"]
    return pack.coded.select("rows", *columns).mapInArrow(run, "g long, key binary, n binary").repartition(num_partitions, "g").sortWithinPartitions("g")


def placed(df: DataFrame, dims: tuple[str, ...], pack: Packing, num_partitions: int, most: int) -> DataFrame:
    """g, key (of the tree's dims), n of every row that has travelled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for g, key, n in opened(batch):
                n = np.ones(len(key), np.int64) if n is None else n
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), g)), pa.array(key), pa.array(n)], ["g", "key", "n"])

    return travelled(df, dims, pack, num_partitions, most).mapInArrow(run, "g long, key long, n long")


def added(x: np.ndarray, n: np.ndarray | None, size: int) -> np.ndarray:
    """Supports of the numbers below ``size``."""
    return np.bincount(x, minlength=size) if n is None else np.bincount(x, n, size).astype(np.int64)  # doubles hold whole numbers to 2^53


def total(table: np.ndarray) -> np.ndarray:
    """The sum along the middle of three dims, in the table's own type; where the last dim is short, ``reduce`` takes several times as long."""
    return np.einsum("qsr->qr", table)


def sorted_runs(key: np.ndarray, n: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order and their supports."""
    if n is None:
        key = np.sort(key)
        first = Kernel.starts(key)
        return key[first], np.diff(np.append(first, len(key)))
    key, wide = key.astype(np.int64, copy=False), int(n.max()) + 1
    if int(key.max()) < (1 << 62) // wide:  # a number for both: sorting it is faster than sorting places
        both = np.sort(key * wide + n)
        key = both // wide
        n = both - key * wide
    else:
        order = np.argsort(key)
        key, n = key[order], n[order]
    first = Kernel.starts(key)
    return key[first], np.add.reduceat(n, first)


def largest(sizes: tuple[int, ...], room: int) -> int:
    """Cells of a table of some of the dims, taken from the largest one on while there is room."""
    out = 1
    for s in sorted(sizes, reverse=True):
        out *= s if out * s <= room else 1
    return out


def repeats(key: np.ndarray) -> bool:
    """Would merging leave about half of the rows or fewer?  Told by equal keys among some of them."""
    some = key[:: max(1, len(key) // min(LOOK, max(SURE, len(key) // 8)))]
    equal = len(some) - len(sorted_runs(some, None)[0])
    return equal > 0 and len(some) ** 2 / (2 * equal) * 2 <= len(key)


@dataclass
class Columns:
    """Rows as codes: of the pinned prefix (minus ``start``, below ``wide``) and of each later dim; supports, None: 1 each.  ``most``: rows of frequent cells that may be swept at a time; given, numbers are made again for each table instead of kept."""

    start: int
    wide: int
    lead: np.ndarray | None
    codes: list[np.ndarray]
    n: np.ndarray | None
    most: int | None

    @classmethod
    def parked(cls, group: Parked, sizes: tuple[int, ...], pinned: int, some: int, most: int) -> Columns:
        """The rows of a parked group that agree in the pinned dims, read ``some`` at a time."""
        own = [cls.of(Relation((), sizes, key, None if n.max() == 1 else n.copy(), []), pinned, most) for key, n in group.pieces(some)]
        n = None if all(x.n is None for x in own) else np.concatenate([np.ones(len(x), np.int64) if x.n is None else x.n for x in own])
        return cls(own[0].start, 1, None, [np.concatenate([x.codes[i] for x in own]) for i in range(len(sizes) - pinned)], n, most)

    @classmethod
    def of(cls, r: Relation, pinned: int, most: int | None = None) -> Columns:
        """The rows of ``r`` are let go."""
        w, sizes, rows = r.weight(pinned), r.sizes[pinned:], len(r.key)
        start = int(r.key.min()) // w
        wide = int(r.key.max()) // w - start + 1
        lead = np.empty(rows, np.min_scalar_type(wide)) if wide > 1 else None
        codes = [np.empty(rows, np.min_scalar_type(s)) for s in sizes]
        for at in range(0, rows, APART):
            key = r.key[at : at + APART].astype(np.int64)
            for i in range(len(sizes) - 1, -1, -1):
                above = key // sizes[i]
                codes[i][at : at + APART] = key - above * sizes[i]
                key = above
            if lead is not None:
                lead[at : at + APART] = key - start
        n, r.key, r.n = r.n, None, None
        return cls(start, wide, lead, codes, n, most)

    def __len__(self) -> int:
        return len(self.codes[0])

    def apart(self, codes: np.ndarray, wide: int) -> Iterator[tuple[int, Columns]]:
        """(code, its rows), in the order of a column of codes below ``wide``; no rows are moved that lie in this order."""
        ends = np.cumsum(np.bincount(codes, minlength=wide)).tolist()
        if not (codes[1:] >= codes[:-1]).all():
            order = np.argsort(codes, kind="stable")
            rows = [c[order] for c in self.codes], None if self.n is None else self.n[order]
        else:
            rows = self.codes, self.n
        for code, (first, end) in enumerate(zip([0, *ends], ends, strict=False)):
            if end > first:
                yield code, Columns(0, 1, None, [c[first:end] for c in rows[0]], None if rows[1] is None else rows[1][first:end], self.most)

    def total(self) -> int:
        return len(self) if self.n is None else int(self.n.sum())

    def numbers(self, x: np.ndarray | None, dims: list[tuple[int, int]]) -> np.ndarray:
        """``x`` (none: the prefix) and then the codes of some (later dim, its size) as one number."""
        if x is not None and not dims:
            return x
        out = np.empty(len(self), np.int64)
        for at in range(0, len(out), APART):
            part = out[at : at + APART]
            if x is not None:
                part[:] = x[at : at + APART]
            else:
                part[:] = 0 if self.lead is None else self.lead[at : at + APART]
            for i, s in dims:
                part *= s
                part += self.codes[i][at : at + APART]
        return out


@dataclass
class Counted(Kernel):
    """The sweep by counting; ``n`` is None where every row counts once.  ``take_table``: takes whole tables of counts in place of their cells."""

    take_table: Callable[..., None] | None = None

    def compact(self, r: Relation) -> tuple[np.ndarray, np.ndarray | None]:
        key, n = r.key, r.n
        low = int(key.min())
        span = int(key.max()) - low + 1
        if span * SAVED <= len(key):
            found = added(key - low, n, span)
            key = np.flatnonzero(found)
            n = found[key]
            key += low
        elif repeats(key):
            key, n = sorted_runs(key, n)
        else:
            return key, n
        return key, None if n.max() == 1 else n

    def reach(self, r: Relation, low: int, high: int, rows: int, total: int, after: int) -> tuple[int, int]:
        """(the next prefix length to count, its range; 0: sort instead): the first at which few prefixes are expected to be frequent."""
        best = (len(r.kept), 0)
        for length in range(after + 1, len(r.kept) + 1):
            w = r.weight(length)
            span = high // w - low // w + 1
            if span > max(4 * rows, 1024):
                break
            best = (length, span)
            if 2 * total < self.support * span:
                break
        return best

    def sweep_counted(self, node: Node, r: Relation) -> Iterator[None]:
        """The operator on one node and, depth first, on its children; yields after every node, when its cells are out."""
        if r.n is None and len(r.key) > LOOK:
            r.key.sort()  # once: what is cut from these rows stays nearly in order, and counts of it stay near in memory
            if 4 * len(first := self.starts(r.key)) < 3 * len(r.key):
                r.key, r.n = r.key[first], np.diff(np.append(first, len(r.key)))
            first = None
        stack: list[tuple[Node, Callable[[], Relation | None]]] = [(node, lambda held=[r]: held.pop())]
        r = None
        while stack:
            node, make = stack.pop()
            r, make = make(), None
            if r is None or not len(r.key):
                continue
            if (found := self.tabled(node, r)) is not None:
                yield from self.sweep_table(node, r.sizes, *found)
                found = None
                continue
            if room := self.room(node, r):
                pinned = max(node.fixed, node.root + 1)
                sizes, held = r.sizes, [Columns.of(r, pinned)]
                yield from self.covered(node, sizes, held.pop(), room)
                continue
            key, n = self.compact(r)
            r.key = r.n = None
            if (len(key) if n is None else int(n.sum())) < self.support:
                continue
            slots, k, children = set(node.slots()), len(r.kept), []
            after = max(1, min([*slots, node.fixed + 1])) - 1
            while after < k:
                low = int(key.min())
                length, span = self.reach(r, low, int(key.max()), len(key), len(key) if n is None else int(n.sum()), after)
                w = r.weight(length)
                if span:
                    start = low // w
                    x = key // w
                    x -= start
                    counts = added(x, n, span)
                    found = np.flatnonzero(counts)
                    support = counts[found]
                    prefix = found + start
                else:
                    x, counts = None, None
                    prefix, support = sorted_runs(key // w if w > 1 else key, n)
                longest = prefix, support
                for at in range(length, after, -1):
                    if at < length:
                        prefix = prefix // r.sizes[at]
                        first = self.starts(prefix)
                        prefix, support = prefix[first], np.add.reduceat(support, first)
                    if at > node.fixed:
                        self.output(r, at, prefix, support, [])
                    if at in slots and support.max() >= self.support:
                        children.append((at, key, n, prefix, support))
                if length == k or longest[1].max() < self.support:
                    break
                if longest[1].min() < self.support:
                    if counts is not None:
                        use = (counts >= self.support)[x]
                    else:
                        use = (longest[1] >= self.support)[np.searchsorted(longest[0], key // w)]
                    key, n = key[use], None if n is None else n[use]
                x = counts = None
                after = length
            for at, *rows in sorted(children, key=lambda c: c[0]):  # the largest subtree comes last, when nothing else holds on to these rows
                stack.append((node.child(at), partial(self.cut, r, at, rows)))
            key = n = children = rows = x = counts = None
            yield None

    def tabled(self, node: Node, r: Relation) -> tuple[np.ndarray, list[np.ndarray]] | None:
        """Prefixes that no cell below ``node`` loses, and their rows counted over all other dims (in a list, to be let go); None if the range is too wide.

        The rows of ``r`` are let go when they are counted.
        """
        w = r.weight(max(node.fixed, node.root + 1))
        start = int(r.key.min()) // w
        wide = int(r.key.max()) // w - start + 1
        if wide * w > TABLED * len(r.key):
            return None
        table = added(r.key - start * w, r.n, wide * w)
        if (len(r.key) if r.n is None else int(r.n.sum())) < 1 << 31:
            table = table.astype(np.int32)  # half of the bytes to add up
        r.key = r.n = None
        lead, table = np.arange(start, start + wide), table.reshape(wide, w)
        on = total(table[:, :, None]).reshape(-1) >= self.support
        return (lead, [table]) if on.all() else (lead[on], [table[on]])

    def sweep_table(self, node: Node, sizes: tuple[int, ...], lead: np.ndarray, held: list[np.ndarray]) -> Iterator[None]:
        """``sweep_counted`` where a table of counts takes the rows' place: prefixes and children are sums along one of its dims.

        A child's table holds the frequent prefixes only; yields after every node.
        """
        stack: list[tuple[Node, tuple[int, ...], np.ndarray, Callable[[], np.ndarray]]] = [(node, sizes, lead, held.pop)]
        while stack:
            node, sizes, lead, make = stack.pop()
            table, make = make(), None
            slots, pinned, children = set(node.slots()), max(node.fixed, node.root + 1), []
            t = table.reshape(-1)
            for length in range(len(sizes), pinned - 1, -1):
                if length < len(sizes):
                    t = total(t.reshape(-1, sizes[length], 1)).reshape(-1)
                on = t >= self.support
                if not on.any():
                    continue
                if length > node.fixed and (self.limit is None or length <= self.limit):
                    self.emit_table(node.kept[:length], sizes[pinned:length], lead, t, on)
                if length in slots:
                    children.append((length, on))
            for at, on in reversed(children):
                wide = prod(sizes[pinned:at])
                prefix = (lead[:, None] * wide + np.arange(wide)).reshape(-1)[on]
                stack.append((node.child(at), sizes[:at] + sizes[at + 1 :], prefix, partial(self.summed, table.reshape(len(on), sizes[at], -1), None if on.all() else on)))
            table = t = on = children = None
            yield None

    @staticmethod
    def summed(table: np.ndarray, on: np.ndarray | None) -> np.ndarray:
        """The sum along the middle dim of some of the rows."""
        few = on is not None and 2 * np.count_nonzero(on) < len(on)
        out = total(table[on] if few else table)
        return out if few or on is None else out[on]

    def room(self, node: Node, r: Relation) -> int:
        """Cells for each prefix that no cell below ``node`` loses, up to which tables of some of the later dims are worth it; 0 if none are.

        Where much shorter tables would do, cutting rows takes less time.
        """
        pinned, rows = max(node.fixed, node.root + 1), len(r.key)
        sizes = r.sizes[pinned:]
        if rows < COVERED or len(sizes) < 2:
            return 0
        w = r.weight(pinned)
        wide = int(r.key.max()) // w - int(r.key.min()) // w + 1
        room, enough = TABLED * rows // wide, self.enough(rows if r.n is None else int(r.n.sum()), wide)
        return room if room >= max(sizes) and largest(sizes, room) < enough * max(sizes) else 0

    def enough(self, total: int, wide: int) -> int:
        """Cells for each prefix from which on few are expected to be frequent."""
        return 2 * total // (self.support * wide) + 1

    def covered(self, node: Node, sizes: tuple[int, ...], rows: Columns, room: int) -> Iterator[None]:
        """``sweep_counted`` by tables of counts over as many of the later dims as there is ``room`` for, one for each such choice of dims.

        Every cell of at most so many dims comes from one of them, as a sum.
        The other cells begin with a cell of such a table, so only the rows of
        its frequent cells are swept for them.
        """
        pinned = max(node.fixed, node.root + 1)
        if rows.wide > 1 and len(rows) >= rows.wide * APART:
            for code, own in rows.apart(rows.lead, rows.wide):
                if own.total() >= self.support:
                    own.start = rows.start + code
                    yield from self.covered(node, sizes, own, room)
            return
        for first in range(pinned, len(sizes) + 1):
            kept, own = node.kept[:pinned] + node.kept[first:], sizes[:pinned] + sizes[first:]
            if prod(sizes[first:]) <= room:
                yield from self.leaf(Node(kept, node.fixed, node.root), own, pinned, rows, None, [], first - pinned, rows.start, rows.wide)
                return
            s = sizes[first]
            if s > room:
                yield from self.beyond(Node(kept, pinned, pinned), own, pinned, rows, self.frequent(rows, None, [], rows.wide), None, [], first - pinned, rows.start)
            elif rows.wide == 1 and len(rows) >= s * APART:
                for code, some in rows.apart(rows.codes[first - pinned], s):
                    if some.total() >= self.support:
                        some.start = rows.start * s + code
                        yield from self.grown(kept, own, pinned + 1, some, None, [], first - pinned + 1, some.start, 1, room // s)
                some = None
            else:
                x, dims = (None, [(first - pinned, s)]) if rows.most is not None else (rows.numbers(None, [(first - pinned, s)]), [])
                yield from self.grown(kept, own, pinned + 1, rows, x, dims, first - pinned + 1, rows.start * s, rows.wide * s, room // s)

    def grown(self, kept: tuple[int, ...], sizes: tuple[int, ...], pinned: int, rows: Columns, x: np.ndarray | None, dims: list[tuple[int, int]], after: int, start: int, wide: int, room: int) -> Iterator[None]:
        """The cells that hold the first ``pinned`` of ``kept``: numbers ``x`` (none: to be made of ``dims``) below ``wide``, from ``start``; ``after``: the column of the dim after them."""
        later = sizes[pinned:]
        if prod(later) <= room or min(later) > room:
            whole = prod(later) <= room
            own = kept if whole else kept[:pinned]
            node = Node(own, pinned - 1, pinned - 1)
            yield from self.leaf(node, sizes[: len(own)], pinned, rows, x, dims, after, start, wide, None if whole else (kept, sizes))
            return
        s = later[0]
        if s > room:
            yield from self.beyond(Node(kept, pinned, pinned), sizes, pinned, rows, self.frequent(rows, x, dims, wide), x, dims, after, start)
        else:
            y, more = (None, [*dims, (after, s)]) if rows.most is not None else (rows.numbers(x, [(after, s)]), [])
            yield from self.grown(kept, sizes, pinned + 1, rows, y, more, after + 1, start * s, wide * s, room // s)
        yield from self.grown(kept[:pinned] + kept[pinned + 1 :], sizes[:pinned] + sizes[pinned + 1 :], pinned, rows, x, dims, after + 1, start, wide, room)

    def frequent(self, rows: Columns, x: np.ndarray | None, dims: list[tuple[int, int]], wide: int) -> np.ndarray:
        """Which of the numbers below ``wide`` have the support."""
        return added(rows.numbers(x, dims), rows.n, wide) >= self.support

    def leaf(self, node: Node, sizes: tuple[int, ...], pinned: int, rows: Columns, x: np.ndarray | None, dims: list[tuple[int, int]], after: int, start: int, wide: int, longer: tuple[tuple[int, ...], tuple[int, ...]] | None = None) -> Iterator[None]:
        """All cells of ``node`` from one table; ``longer``: (dims, sizes) of the cells that begin with all dims of ``node`` and go on."""
        later = sizes[pinned:]
        w = prod(later)
        table = added(rows.numbers(x, [*dims, *[(after + i, s) for i, s in enumerate(later)]]), rows.n, wide * w)
        if rows.total() < 1 << 31:
            table = table.astype(np.int32)
        if later:
            lead, table = np.arange(start, start + wide), table.reshape(wide, w)
            on = total(table[:, :, None]).reshape(-1) >= self.support
        else:
            on = table >= self.support
            few = np.flatnonzero(on)
            lead, table, some = few + start, table[few].reshape(-1, 1), on
            on = np.ones(len(few), bool)
        if on.any():
            held = [table] if on.all() else [table[on]]
            lead, table = lead if on.all() else lead[on], None
            yield from self.sweep_table(node, sizes, lead, held)
            if longer is not None:
                kept, all_ = longer
                yield from self.beyond(Node(kept, pinned, pinned - 1), all_, pinned, rows, some, x, dims, after, start)

    def beyond(self, node: Node, sizes: tuple[int, ...], pinned: int, rows: Columns, on: np.ndarray, x: np.ndarray | None, dims: list[tuple[int, int]], after: int, start: int) -> Iterator[None]:
        """Sweep the rows whose first ``pinned`` dims make a number that is ``on``; the others are those from column ``after``."""
        x = rows.numbers(x, dims)
        use = np.flatnonzero(on[x])
        if not len(use):
            return
        ends = [len(use)]
        if rows.most is not None and len(use) > rows.most:  # some whole prefixes at a time; a larger one is split
            use = use[np.argsort(x[use], kind="stable")]
            edges, ends, begin = [*self.starts(x[use]).tolist(), len(use)], [], 0
            for first, end in pairwise(edges):
                if end - begin > rows.most and first > begin:
                    ends.append(first)
                    begin = first
            ends.append(len(use))
        first = 0
        for end in ends:
            own, first = use[first:end], end
            key = x[own] + start
            for i, s in enumerate(sizes[pinned:]):
                key *= s
                key += rows.codes[after + i][own]
            held = [Relation(node.kept, sizes, key, None if rows.n is None else rows.n[own], [])]
            if rows.most is None or len(own) <= rows.most:
                key = own = None
                yield from self.sweep_counted(node, held.pop())
            else:
                r, group = held.pop(), Parked.new()
                with group.file:
                    group.put(r.key, r.n)
                    key = own = r.key = r.n = None
                    yield from Split(self, rows.most).below(node, sizes, pinned, group)

    def emit_table(self, kept: tuple[int, ...], sizes: tuple[int, ...], lead: np.ndarray, t: np.ndarray, on: np.ndarray) -> None:
        """The frequent cells of a table: ``lead`` in mixed radix over the first of ``kept``, then dims of ``sizes``."""
        if self.take_table is not None:
            self.take_table(mask_of(kept, self.d), kept, self.sizes, len(kept) - len(sizes), lead, t, on)
            return
        found, wide = np.flatnonzero(on), prod(sizes)
        first = found // wide
        key = lead[first] * wide + (found - first * wide)
        self.output(Relation(kept, tuple(self.sizes[i] for i in kept), None, None, []), len(kept), key, t[found].astype(np.int64), [])

    def cut(self, r: Relation, slot: int, held: list) -> Relation:
        """The rows of frequent prefixes of length ``slot`` without the dim after it."""
        key, n, prefix, support = held
        held.clear()
        w, below = r.weight(slot), r.weight(slot + 1)
        lead = key // w
        if support.min() < self.support:
            start = int(prefix[0])
            span = int(prefix[-1]) - start + 1
            if span <= max(4 * len(key), 1024):
                table = np.zeros(span, bool)
                table[prefix - start] = support >= self.support
                use = table[lead - start]
            else:
                use = (support >= self.support)[np.searchsorted(prefix, lead)]
            key, lead, n = key[use], lead[use], None if n is None else n[use]
        gone = key // below
        gone -= lead
        gone *= below
        key = key - gone
        sizes = r.sizes[:slot] + r.sizes[slot + 1 :]
        return Relation(r.kept[:slot] + r.kept[slot + 1 :], sizes, key.astype(np.uint32, copy=False) if prod(sizes) < 1 << 32 else key, n, [])


@dataclass
class Parked:
    """Rows of one group in a temp file of the task, as pairs (key, n)."""

    file: object
    start: int
    rows: int

    @classmethod
    def new(cls) -> Parked:
        return cls(tempfile.TemporaryFile(prefix="prefixcube-"), 0, 0)

    def put(self, key: np.ndarray, n: np.ndarray | None) -> None:
        data = np.empty((len(key), 2), np.int64)
        data[:, 0], data[:, 1] = key, 1 if n is None else n
        view, at = memoryview(data).cast("B"), (self.start + self.rows) * 16
        while len(view):
            done = os.pwrite(self.file.fileno(), view, at)
            view, at = view[done:], at + done
        self.rows += len(key)

    def pieces(self, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for at in range(0, self.rows, most):
            wanted = min(most, self.rows - at)
            data = np.empty((wanted, 2), np.int64)
            view, place = memoryview(data).cast("B"), (self.start + at) * 16
            while len(view):
                done = os.preadv(self.file.fileno(), [view], place)
                if not done:
                    raise OSError("a parked group is shorter than what was written")
                view, place = view[done:], place + done
            yield data[:, 0], data[:, 1]


@dataclass
class Split:
    """Groups beyond ``most`` rows, split in the temp folder by the dims after the pinned ones."""

    kernel: Counted
    most: int

    def sweep(self, node: Node, sizes: tuple[int, ...], group: Parked) -> Iterator[None]:
        """All cells below ``node`` that hold the one leading value of ``group``, whose rows agree in the first ``node.root + 1`` dims.

        The rows are held as codes and counted where these fit, else split.
        """
        lead, kernel, k = node.root + 1, self.kernel, len(node.kept)
        total, some = 0, 0
        for key, n in group.pieces(streamed_rows(self.most, kernel.d)):
            total, some = total + int(n.sum()), int(key[0])
        if total < kernel.support:
            return
        if room := self.room(sizes[lead:], group.rows, total):
            rows = [Columns.parked(group, sizes, lead, max(1, streamed_rows(self.most, kernel.d) // 4), self.most)]
            yield from kernel.covered(node, sizes, rows.pop(), room)
            return
        if lead >= k:  # equal rows only
            whole = Relation(node.kept, sizes, None, None, [])
            kernel.output(whole, lead, np.array([some]), np.array([total]), [])
            yield None
            return
        whole = Relation(node.kept, sizes, None, None, [])
        kernel.output(whole, lead, np.array([some // whole.weight(lead)]), np.array([total]), [])
        yield None
        yield from self.below(Node(node.kept, lead, lead - 1), sizes, lead, group)

    def below(self, node: Node, sizes: tuple[int, ...], lead: int, group: Parked) -> Iterator[None]:
        """All cells of more than ``lead`` dims below ``node``, where the rows of ``group`` agree in the first ``lead``."""
        whole = Relation(node.kept, sizes, None, None, [])
        for q in range(lead, lead + 1 if node.root == lead else len(node.kept)):
            own = Node(node.kept[:lead] + node.kept[q:], lead, lead)
            yield from self.parts(own, sizes[:lead] + sizes[q:], group, whole.weight(lead), whole.weight(q), whole.weight(q + 1), sizes[q])

    def room(self, later: tuple[int, ...], rows: int, total: int) -> int:
        """Cells that a table may have where the rows of a group are held as codes, in the bytes that the sweep of ``most`` takes; 0: the group must be split."""
        if not later or not COVERED <= rows <= CODED * self.most:
            return 0
        bytes_ = self.most * (16 * self.kernel.d + 64)
        codes = rows * sum(np.min_scalar_type(s).itemsize for s in later)
        if rows >= max(later) * APART:
            codes = 2 * codes + 8 * rows
        one = 8 if total == rows else 16
        room = min(TABLED * rows, (bytes_ - codes) // 12, (bytes_ - codes - one * rows) // 8)
        if room < max(later):
            return 0
        return room if prod(later) <= room or largest(later, room) >= self.kernel.enough(total, 1) else 0

    def parts(self, node: Node, sizes: tuple[int, ...], group: Parked, above: int, at: int, below: int, size: int) -> Iterator[None]:
        """Sweep the rows of ``group`` without the dims before the one at weight ``below``, as a root that pins one dim more."""
        rows, supports = np.zeros(size, np.int64), np.zeros(size, np.int64)
        wide = streamed_rows(self.most, self.kernel.d)
        for key, n in group.pieces(wide):
            code = key // below % size
            rows += np.bincount(code, minlength=size)
            supports += np.bincount(code, n, size).astype(np.int64)
        rows[supports < self.kernel.support] = 0  # no frequent cell holds these values
        place = np.full(size, -1)
        bins: list[Parked] = []
        file, start, room = tempfile.TemporaryFile(prefix="prefixcube-"), 0, 0
        with file:
            for value in np.flatnonzero(rows).tolist():
                if not bins or rows[value] > room:
                    bins.append(Parked(file, start, 0))
                    room = self.most
                place[value] = len(bins) - 1
                start += int(rows[value])
                room -= int(rows[value])
            for key, n in group.pieces(wide):
                bin_ = place[key // below % size]
                on = bin_ >= 0
                key, n, bin_ = key[on], n[on], bin_[on]
                key = key // above * at + key % at
                order = np.argsort(bin_.astype(np.min_scalar_type(len(bins))), kind="stable")
                key, n, bin_ = key[order], n[order], bin_[order]
                starts = self.kernel.starts(bin_)
                for first, end in zip(starts, [*starts[1:], len(bin_)], strict=False):
                    bins[bin_[first]].put(key[first:end], n[first:end])
            for part in bins:
                if part.rows > self.most:
                    yield from self.sweep(node, sizes, part)
                else:
                    for key, n in part.pieces(self.most):
                        yield from self.kernel.sweep_counted(node, Relation(node.kept, sizes, key.copy(), None if n.max() == 1 else n.copy(), []))


def gathered(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[list[tuple[int, np.ndarray, np.ndarray | None]] | tuple[int, Parked]]:
    """Pieces sorted by g as [(tree, key, n), ...] of whole groups, at most ``most`` rows, or as (g, parked rows) of one larger group; n is None where all are 1."""
    held: list[tuple] = []
    own: list[tuple] = []
    size = count = 0
    last, parked = None, None

    def joined(parts: list[tuple]) -> list[tuple[int, np.ndarray, np.ndarray | None]]:
        out = []
        for tree, some in groupby(parts, lambda part: part[0] // WIDEST):
            _, keys, supports = zip(*some, strict=True)
            n = None if all(n is None for n in supports) else np.concatenate([np.ones(len(k), np.int64) if n is None else n for k, n in zip(keys, supports, strict=True)])
            out.append((tree, np.concatenate(keys), n))
        parts.clear()
        return out

    for batch in batches:
        for g, key, n in opened(batch):
            if g != last:
                if parked is not None:
                    yield last, parked
                    parked.file.close()
                    parked = None
                held += own
                size, own, count, last = size + count, [], 0, g
            if parked is None and size + count + len(key) > most and held:
                size = 0
                yield joined(held)
            if parked is None and count + len(key) > most:
                parked = Parked.new()
                for part in own:
                    parked.put(*part[1:])
                own, count = [], 0
            if parked is None:
                own.append((g, key, n))
                count += len(key)
            else:
                parked.put(key, n)
    if parked is not None:
        yield last, parked
        parked.file.close()
    if held or own:
        held += own
        own = []
        yield joined(held)


class Digest:
    """Takes cells as ``Cells`` does, and keeps of every cuboid: cells, rows, most, least, and of each dim the sum of value * support."""

    def __init__(self, books: list[pa.Array], whole: list[int], schema: pa.Schema):
        self.values = {i: books[i].fill_null(0).to_numpy(zero_copy_only=False) for i in whole}
        self.whole, self.schema, self.found, self.size = whole, schema, {}, 0

    def add(self, mask: int, codes: dict[int, np.ndarray], n: np.ndarray, parts: list[np.ndarray]) -> None:
        sums = [int(np.dot(self.values[i][codes[i]], n)) if i in codes else 0 for i in self.whole]
        self.put(mask, [len(n), int(n.sum()), int(n.max()), int(n.min()), *sums])

    def add_table(self, mask: int, kept: tuple[int, ...], sizes: tuple[int, ...], pinned: int, lead: np.ndarray, t: np.ndarray, on: np.ndarray) -> None:
        """Cells of a table of counts, those that are ``on``: the sums by a dim's value come from sums along the dims after it."""
        cells, sums = int(np.count_nonzero(on)), {}
        least = int(t.min()) if cells == len(t) else int(t.min(where=on, initial=np.iinfo(t.dtype).max))
        most = int(t.max())
        t = t if cells == len(t) else t * on
        for i in reversed(kept[pinned:]):
            t = t.reshape(-1, sizes[i])
            if i in self.values:
                sums[i] = int(np.dot(self.values[i], np.add.reduce(t, axis=0, dtype=np.int64)))
            t = total(t[:, :, None]).reshape(-1)
        t = t.astype(np.int64)
        rows = int(t.sum())
        for i in reversed(kept[:pinned]):
            lead, code = np.divmod(lead, sizes[i])
            if i in self.values:
                sums[i] = int(np.dot(self.values[i][code], t))
        self.put(mask, [cells, rows, most, least, *[sums.get(i, 0) for i in self.whole]])

    def put(self, mask: int, new: list[int]) -> None:
        old = self.found.get(mask)
        self.found[mask] = new if old is None else [old[0] + new[0], old[1] + new[1], max(old[2], new[2]), min(old[3], new[3]), *[a + b for a, b in zip(old[4:], new[4:], strict=True)]]

    def flush(self) -> Iterator[pa.RecordBatch]:
        return iter(())

    def close(self) -> Iterator[pa.RecordBatch]:
        rows = [(mask, *row) for mask, row in self.found.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(self.schema)], schema=self.schema)


def cells(df: DataFrame, spec: CubeSpec, pack: Packing, num_partitions: int, most: int = HELD, digest: tuple[str, ...] | None = None) -> DataFrame:
    """All cells in internal form, or a digest of each task's cells of every cuboid over the dims of ``digest``."""
    from pyspark.sql.pandas.types import to_arrow_schema

    dims, d, support, limit = spec.dims, len(spec.dims), spec.min_support, spec.max_dims_in_cell
    sizes, plain = tuple(pack.sizes[c] for c in dims), replace(pack, coded=None)
    if digest is None:
        named = {f.name: f.dataType for f in df.schema.fields}
        fields = T.StructType([T.StructField("cuboid", T.LongType()), *[T.StructField(c, named[c]) for c in dims], T.StructField("support", T.LongType())])
    else:
        fields = T.StructType([T.StructField(c, T.LongType()) for c in ("cuboid", "cells", "rows", "most", "least", *[f"s_{c}" for c in digest])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema, books = to_arrow_schema(fields), [plain.book(c) for c in dims]
        sink = Cells(list(dims), books, [], schema) if digest is None else Digest(books, [dims.index(c) for c in digest], schema)
        kernel = Counted(d, support, (), sizes, limit=limit, emit=sink.add, take_table=None if digest is None else sink.add_table)

        def sweeps() -> Iterator[None]:
            for found in gathered(batches, most):
                if isinstance(found, tuple):
                    g, group = found
                    tree = g // WIDEST
                    yield from Split(kernel, most).sweep(root(tree, d), sizes[tree:], group)
                    continue
                while found:
                    tree, key, n = found.pop()
                    held = [Relation(tuple(range(tree, d)), sizes[tree:], key, n, [])]
                    key = n = None
                    yield from kernel.sweep_counted(root(tree, d), held.pop())

        for _ in sweeps():
            if sink.size >= FLUSH:
                yield from sink.flush()
        yield from sink.flush()
        if digest is not None:
            yield from sink.close()

    return travelled(df, dims, pack, num_partitions, most).mapInArrow(run, fields)
