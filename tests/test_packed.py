"""The sweep on packed rows, against counting by hand."""

import random
from collections import Counter
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from prefixcube.cube import cube_digest, iceberg_cube
from prefixcube.operators import packed
from prefixcube.operators.kernel import Relation
from prefixcube.plans import lattice, workloads
from prefixcube.spec import CubeSpec

DIMS = ("a", "b", "c", "d")


def by_hand(data, m):
    found = Counter()
    for row in data:
        for k in range(1, 5):
            for kept in combinations(range(4), k):
                found[lattice.mask_of(kept, 4), *(row[i] if i in kept else None for i in range(4))] += 1
    return {k: n for k, n in found.items() if n >= m}


def rows_of(n):
    rng = random.Random(5)
    return [(rng.choice((-7, -3, 0, None)), rng.randrange(6), rng.choice((3, None)), min(rng.randrange(9), rng.randrange(9))) for _ in range(n)]


@pytest.mark.parametrize("m", [1, 4])
@pytest.mark.parametrize("memory_mb", [None, 0.0001, 0.004])
def test_packed_cube(spark, monkeypatch, memory_mb, m):
    """Nulls, negative values and copies; groups that fit the budget, and groups that are split down to single rows."""
    monkeypatch.setattr(packed, "LEAST_ROWS", 1)
    data = rows_of(700)
    df = spark.createDataFrame(data, "a int, b bigint, c int, d int")
    how = {} if memory_mb is None else {"mode": "external", "memory_mb": memory_mb}
    spec = CubeSpec(DIMS, m)
    cells = iceberg_cube(df, spec, num_partitions=3, **how)
    found = cells.collect()
    assert {(r.cuboid, *(r[c] for c in DIMS)): r.support for r in found} == by_hand(data, m) and len(found) == len(by_hand(data, m))
    assert cells.dtypes[1:5] == df.dtypes
    assert sorted(map(tuple, cube_digest(df, spec, DIMS, num_partitions=3, **how).collect())) == sorted(map(tuple, workloads.digest(cells, DIMS).collect()))


def test_what_travels(spark, monkeypatch):
    """One exchange of packed rows, merged before it: three numbers each, whatever the dims."""
    monkeypatch.setattr(packed, "LEAST_ROWS", 1)
    df = spark.createDataFrame([(1, 2, 3, 4)] * 50, "a int, b int, c int, d int").coalesce(1)
    pack = packed.packing(df, CubeSpec(DIMS))
    placed = packed.placed(df, DIMS, pack, 2, packed.HELD)
    assert placed.dtypes == [("g", "bigint"), ("key", "bigint"), ("n", "bigint")]
    assert [r.n for r in placed.collect()] == [50] * 4
    plan = iceberg_cube(df, CubeSpec(DIMS, 2))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.count("PythonUDF") == 0


def test_a_large_group_is_split(monkeypatch):
    """No sweep gets more rows than the budget, and all cells are made."""
    rng, held = np.random.default_rng(2), []
    sizes = (2, 5, 4, 3)
    key = np.sort(rng.integers(0, 60, 900))
    found = {}

    def add(mask, codes, n, parts):
        for i in range(len(n)):
            cell = (mask, *(int(codes[j][i]) if j in codes else None for j in range(4)))
            assert cell not in found
            found[cell] = int(n[i])

    kernel = packed.Counted(4, 3, (), sizes, emit=add)
    own = kernel.sweep_counted
    monkeypatch.setattr(kernel, "sweep_counted", lambda node, r: (held.append(len(r.key)), own(node, r))[1])
    group = packed.Parked.new()
    group.put(key, np.ones(900, np.int64))
    for _ in packed.Split(kernel, 40).sweep(lattice.root(0, 4), sizes, group):
        pass
    assert held and max(held) <= 40
    want = Counter()
    for k in key.tolist():
        row = (0, k // 12, k // 3 % 4, k % 3)
        for n in range(4):
            for kept in combinations((1, 2, 3), n):
                want[lattice.mask_of((0, *kept), 4), *(row[i] if i in (0, *kept) else None for i in range(4))] += 1
    assert found == {k: n for k, n in want.items() if n >= 3}


@pytest.mark.parametrize("wide", [1 << 14, 40])
def test_counting_and_sorting_agree(wide):
    """Ranges too wide to count are sorted."""
    key = np.random.default_rng(3).integers(0, wide**3, 5000) % (wide**3 // 7)
    out = [{}, {}]
    for cells, many in zip(out, (1, 3)):
        kernel = packed.Counted(3, 2 * many, (), (wide,) * 3, emit=lambda mask, codes, n, parts, cells=cells, many=many: cells.update({(mask, *(int(c[i]) for _, c in sorted(codes.items()))): int(n[i]) // many for i in range(len(n))}))
        for _ in kernel.sweep_counted(lattice.root(0, 3), Relation((0, 1, 2), (wide,) * 3, key.copy(), None if many == 1 else np.full(5000, many), [])):
            pass
    want = Counter()
    for k in key.tolist():
        row = (k // wide**2, k // wide % wide, k % wide)
        for kept in ((0,), (0, 1), (0, 2), (0, 1, 2)):
            want[lattice.mask_of(kept, 3), *(row[i] for i in kept)] += 1
    assert out[0] == out[1] == {k: n for k, n in want.items() if n >= 2}


def test_measures_and_texts_go_the_other_way(spark, monkeypatch):
    monkeypatch.setattr(packed, "LEAST_ROWS", 1)
    df = spark.range(40).select((F.col("id") % 3).alias("a"), F.col("id").cast("string").alias("b"), F.lit(1 << 40).alias("c") * F.col("id"))
    for dims in (("a", "b"), ("a", "c * id")):
        assert packed.packing(df.toDF("a", "b", "c * id"), CubeSpec(dims)) is None


def test_rows_travel_in_pieces(spark, monkeypatch):
    """Many rows of a group are one row of bytes, and come out as they went in, with and without supports."""
    monkeypatch.setattr(packed, "LEAST_ROWS", 1)
    monkeypatch.setattr(packed, "PIECE", 16)
    data = [(i % 3, i // 3 % 40, i % 7, i % 50) for i in range(4200)] * 2 + [(0, 0, 0, 0)]
    df = spark.createDataFrame(data, "a int, b int, c int, d int").coalesce(1)
    pack = packed.packing(df, CubeSpec(DIMS))
    sizes = tuple(pack.sizes[c] for c in DIMS)
    found = Counter()
    for r in packed.placed(df, DIMS, pack, 3, packed.HELD).collect():
        found[r.g, r.key] += r.n
    want = Counter()
    for row in data:
        for j in range(4):
            key = 0
            for v, s in zip(row[j:], sizes[j:], strict=True):
                key = key * s + v
            want[j * packed.WIDEST + row[j], key] += 1
    assert found == want
    assert packed.travelled(df, DIMS, pack, 3, packed.HELD).count() <= len(want) / 16 + len({g for g, _ in want})


@pytest.mark.parametrize("weighted", [False, True])
@pytest.mark.parametrize("m", [1, 3, 40])
def test_a_counted_node_takes_no_rows_to_its_children(monkeypatch, m, weighted):
    """Where all dims of a node are counted at once, cells below it are sums of that table; as a digest too."""
    monkeypatch.setattr(packed.Counted, "cut", lambda *a: pytest.fail("rows were cut"))
    sizes, rng = (3, 5, 4, 3), np.random.default_rng(4)
    key = rng.integers(20, 170, 900)
    n = rng.integers(1, 4, 900) if weighted else None
    found, tables = {}, packed.Digest([pa.array(range(s)) for s in sizes], [0, 1, 2, 3], None)

    def add(mask, codes, n, parts):
        for i in range(len(n)):
            cell = (mask, *(int(codes[j][i]) if j in codes else None for j in range(4)))
            assert cell not in found
            found[cell] = int(n[i])

    for kernel in (packed.Counted(4, m, (), sizes, emit=add), packed.Counted(4, m, (), sizes, take_table=tables.add_table)):
        for _ in kernel.sweep_counted(lattice.root(0, 4), Relation((0, 1, 2, 3), sizes, key.copy(), n if n is None else n.copy(), [])):
            pass
    want, sums = Counter(), {}
    for k, s in zip(key.tolist(), [1] * 900 if n is None else n.tolist(), strict=True):
        row = (k // 60, k // 12 % 5, k // 3 % 4, k % 3)
        for r in range(4):
            for kept in combinations((1, 2, 3), r):
                want[lattice.mask_of((0, *kept), 4), *(row[i] if i in (0, *kept) else None for i in range(4))] += s
    want = {k: s for k, s in want.items() if s >= m}
    for (mask, *row), s in want.items():
        sums.setdefault(mask, []).append((row, s))
    assert found == want
    assert tables.found == {mask: [len(c), sum(s for _, s in c), max(s for _, s in c), min(s for _, s in c), *[sum((row[i] or 0) * s for row, s in c) for i in range(4)]] for mask, c in sums.items()}


def test_rows_that_do_not_repeat_are_not_sorted_to_merge_them(monkeypatch):
    """A look at some of the rows tells, in small relations too; copies are merged at once where rows are in order anyway."""
    seen, own = [], packed.sorted_runs
    monkeypatch.setattr(packed, "sorted_runs", lambda key, n: (seen.append(len(key)), own(key, n))[1])
    rng = np.random.default_rng(6)
    kernel = packed.Counted(3, 2, (), (1 << 14,) * 3)
    key = rng.permutation(1 << 16)[:20000] * (1 << 20)
    got, n = kernel.compact(Relation((0, 1, 2), (1 << 14,) * 3, key, None, []))
    assert got is key and n is None and max(seen) < 20000
    copies = np.repeat(key, 4)
    got, n = kernel.compact(Relation((0, 1, 2), (1 << 14,) * 3, rng.permutation(copies), None, []))
    assert got.tolist() == sorted(key.tolist()) and set(n.tolist()) == {4}


def test_rows_are_handed_on_in_the_bytes_of_a_sweep(monkeypatch):
    """A row that only goes from one file to another takes fewer bytes than one that is swept, so more of them are read at a time."""
    seen, own = [], packed.Parked.pieces
    monkeypatch.setattr(packed.Parked, "pieces", lambda self, most: (seen.append(most), own(self, most))[1])
    kernel = packed.Counted(8, 3, (), (2, *[3] * 7))
    group = packed.Parked.new()
    group.put(np.random.default_rng(2).integers(0, 3**7, 900), np.ones(900, np.int64))
    for _ in packed.Split(kernel, 100).sweep(lattice.root(0, 8), (2, *[3] * 7), group):
        pass
    assert max(seen) == packed.streamed_rows(100, 8) and 100 < max(seen) <= 100 * (16 * 8 + 64) // packed.STREAMED


def counted_by_hand(sizes, key, n, m):
    """Cells of all rows' one leading value, by the later dims."""
    want = Counter()
    codes = [key // int(np.prod(sizes[i + 1 :])) % sizes[i] for i in range(len(sizes))]
    for row, s in zip(zip(*[c.tolist() for c in codes], strict=True), [1] * len(key) if n is None else n.tolist(), strict=True):
        for k in range(len(sizes)):
            for kept in combinations(range(1, len(sizes)), k):
                want[lattice.mask_of((0, *kept), len(sizes)), *(row[i] if i in (0, *kept) else None for i in range(len(sizes)))] += s
    return {k: s for k, s in want.items() if s >= m}


def taken(found, d):
    def add(mask, codes, n, parts):
        for i in range(len(n)):
            cell = (mask, *(int(codes[j][i]) if j in codes else None for j in range(d)))
            assert cell not in found
            found[cell] = int(n[i])

    return add


@pytest.mark.parametrize("apart", [8, 1 << 12])
@pytest.mark.parametrize("weighted", [False, True])
def test_rows_are_counted_by_some_dims_at_a_time(monkeypatch, apart, weighted):
    """Rows are not cut for a child where cells of so many dims are rare; those of frequent cells are."""
    monkeypatch.setattr(packed, "APART", apart)
    sizes, rng, cut, found = (2, *[12] * 5), np.random.default_rng(7), [], {}
    key = 12**5 + np.append(rng.integers(0, 12**5, 3000), np.repeat(rng.integers(0, 12**5, 3), 9))
    n, m = (rng.integers(1, 3, len(key)), 12) if weighted else (None, 7)
    own = packed.Counted.cut
    monkeypatch.setattr(packed.Counted, "cut", lambda self, r, slot, held: (cut.append(len(held[0])), own(self, r, slot, held))[1])
    kernel = packed.Counted(6, m, (), sizes, emit=taken(found, 6))
    for _ in kernel.sweep_counted(lattice.root(0, 6), Relation(tuple(range(6)), sizes, key.copy(), None if n is None else n.copy(), [])):
        pass
    assert found == counted_by_hand(sizes, key, n, m)
    assert any(k[0] == 0 for k in found) and max(cut, default=0) < 300


@pytest.mark.parametrize("most", [150, 400])
def test_a_group_beyond_the_budget_is_counted_where_its_codes_fit(monkeypatch, most):
    """It is read once and not split; frequent cells that hold more rows than the budget are."""
    read, own = [], packed.Parked.pieces
    monkeypatch.setattr(packed.Parked, "pieces", lambda self, some: (read.append(self.rows), own(self, some))[1])
    sizes, rng = (2, *[6] * 5), np.random.default_rng(8)
    for copies in (0, 500):
        key, found = 6**5 + np.append(rng.integers(0, 6**5, 1000), np.full(copies, 77)), {}
        kernel, group = packed.Counted(6, 40, (), sizes, emit=taken(found, 6)), packed.Parked.new()
        group.put(key, None)
        read.clear()
        for _ in packed.Split(kernel, most).sweep(lattice.root(0, 6), sizes, group):
            pass
        assert found == counted_by_hand(sizes, key, None, 40)
        if not copies:
            assert read == [1000, 1000]  # for its total, and for its codes


def test_dims_are_computed_once(spark, monkeypatch):
    """Bounds and packed rows come from one pass over the table; ranges of batches, nulls and all-null batches included."""
    monkeypatch.setattr(packed, "LEAST_ROWS", 1)
    seen = spark.sparkContext.accumulator(0)
    data = [(i // 700 * 1000 - 500 if i % 7 else None, i % 5 if i >= 600 else None, i % 3) for i in range(1500)]

    def counted(batches):
        for batch in batches:
            seen.add(len(batch))
            yield batch

    df = spark.createDataFrame(data, "a long, b int, c int").coalesce(1).mapInArrow(counted, "a long, b int, c int")
    found = {(r.cuboid, r.a, r.b, r.c): r.support for r in iceberg_cube(df, CubeSpec(("a", "b", "c"), 4), num_partitions=2).collect()}
    want = Counter()
    for row in data:
        for k in (1, 2, 3):
            for kept in combinations(range(3), k):
                want[lattice.mask_of(kept, 3), *(row[i] if i in kept else None for i in range(3))] += 1
    assert found == {k: n for k, n in want.items() if n >= 4}
    assert seen.value == len(data)
