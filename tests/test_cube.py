"""Every method and strategy against counting by hand, on the worked example and on random tables."""

from collections import Counter, defaultdict
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from prefixcube.cube import full_cube, iceberg_cube
from prefixcube.operators import encode
from prefixcube.plans import lattice
from prefixcube.spec import CubeSpec, Measure

EXAMPLE = "11111 11112 11122 11211 21111 21121 21122 31111 31121 31122 31221 31223 41111 42111 42112 43121".split()
GOLDEN = {1: 239, 2: 101, 3: 56, 4: 32, 5: 22}

VARIANTS = {
    "kernel": {},
    "kernel_range": {"exchange": "range"},
    "kernel_per_tree": {"parallel": "per_tree"},
    "kernel_local": {"parallel": "local"},
    "kernel_heavy": {"heavy_threshold": 5},
    "kernel_unshared": {"share_chain": False},
    "kernel_unpruned": {"prune": False},
    "fold": {"fold_rare": True},
    "level": {"strategy": "level"},
    "level_heavy": {"strategy": "level", "heavy_threshold": 5},
    "kernel_heavy_twice": {"heavy_threshold": 2, "refinements": 2},
    "kernel_unrefined": {"heavy_threshold": 0},
    "level_aggregates": {"strategy": "level", "support_via": "agg_join"},
    "level_per_tree": {"strategy": "level", "parallel": "per_tree"},
    "level_unpruned": {"strategy": "level", "prune": False},
    "node": {"strategy": "node"},
    "external": {"mode": "external"},
    "external_small": {"mode": "external", "memory_mb": 0.001},
    "naive_cube": {"method": "naive_cube"},
    "chain_only": {"method": "chain_only"},
    "min_chains": {"method": "chain_only", "cover": "min_chains"},
    "bottom_up": {"method": "bottom_up"},
    "bottom_up_level": {"method": "bottom_up", "strategy": "level"},
    "folded_tree": {"method": "folded_tree"},
    "task_tree": {"method": "task_tree", "num_tasks": 5},
}


def brute(rows, d, m, apex=False, weights=None):
    cells = Counter()
    for i, row in enumerate(rows):
        for k in range(0 if apex else 1, d + 1):
            for kept in combinations(range(d), k):
                cells[lattice.mask_of(kept, d), *(row[i] if i in kept else None for i in range(d))] += 1 if weights is None else weights[i]
    return {c: n for c, n in cells.items() if n >= m}


def got(df, dims):
    out = {}
    for r in df.collect():
        key = (r.cuboid, *(r[c] for c in dims))
        assert key not in out, f"made twice: {key}"
        out[key] = r.support
    return out


@pytest.fixture(scope="module")
def example(spark):
    return spark.createDataFrame([tuple(map(int, x)) for x in EXAMPLE], "a int, b int, c int, d int, e int")


@pytest.mark.parametrize("name", VARIANTS)
def test_example(example, name):
    spec = CubeSpec(tuple("abcde"), 4, order="given")
    rows = [tuple(map(int, x)) for x in EXAMPLE]
    assert len(brute(rows, 5, 4)) == GOLDEN[4]
    assert got(iceberg_cube(example, spec, num_partitions=3, **VARIANTS[name]), spec.dims) == brute(rows, 5, 4)


@pytest.mark.parametrize("m", GOLDEN)
def test_supports(example, m):
    assert iceberg_cube(example, CubeSpec(tuple("abcde"), m), num_partitions=2).count() == GOLDEN[m]


def table(spark, seed, n, cards, nulls=True):
    rng = np.random.default_rng(seed)
    data = [tuple(None if nulls and rng.random() < 0.1 else f"v{int(c * rng.random() ** 2)}" if i % 2 else int(c * rng.random() ** 2) for i, c in enumerate(cards)) + (int(rng.integers(-5, 9)), float(rng.normal()) if rng.random() < 0.8 else None) for _ in range(n)]
    kinds = [f"d{i} {'string' if i % 2 else 'int'}" for i in range(len(cards))]
    return data, spark.createDataFrame(data, ", ".join([*kinds, "x int", "y double"]))


@pytest.mark.parametrize("name", VARIANTS)
def test_random_with_nulls_and_measures(spark, name):
    data, df = table(spark, 3, 260, (9, 4, 3, 2))
    dims = tuple(f"d{i}" for i in range(4))
    measures = tuple(Measure(f"m_{fn}_{c}", fn, c) for c in ("x", "y") for fn in ("count", "sum", "min", "max", "avg", "var")) + (Measure("rows", "count"),)
    spec = CubeSpec(dims, 6, measures, include_apex=True)
    cells = defaultdict(list)
    for row in data:
        for k in range(5):
            for kept in combinations(range(4), k):
                cells[lattice.mask_of(kept, 4), *(row[i] if i in kept else None for i in range(4))].append(row[4:])
    found = iceberg_cube(df, spec, num_partitions=3, **VARIANTS[name]).collect()
    assert {(r.cuboid, *(r[c] for c in dims)): r.support for r in found} == {k: len(v) for k, v in cells.items() if len(v) >= 6} and len(found) == len({tuple(r[:5]) for r in found})
    for r in found:
        own = cells[r.cuboid, *(r[c] for c in dims)]
        assert r["rows"] == len(own)
        for j, c in enumerate(("x", "y")):
            v = [o[j] for o in own if o[j] is not None]
            assert r[f"m_count_{c}"] == len(v)
            want = (sum(v), min(v), max(v), np.mean(v), np.var(v)) if v else (None,) * 5
            for fn, w in zip(("sum", "min", "max", "avg", "var"), want):
                assert r[f"m_{fn}_{c}"] == w or abs(r[f"m_{fn}_{c}"] - w) < 1e-9


EDGE = {
    "empty": ([], 2, 1), "one_row": ([(1, 2)], 2, 1), "one_dim": ([(1,), (1,), (2,)], 1, 2), "all_equal": ([(1, 1, 1)] * 9, 3, 4), "all_different": ([(i, -i, i * i) for i in range(20)], 3, 1),
    "support_is_n": ([(1, i % 2) for i in range(6)], 2, 6), "support_beyond_n": ([(1, 1)] * 3, 2, 4), "half_in_one": ([(0 if i < 60 else i, i % 5, i % 3) for i in range(100)], 3, 3),
}


@pytest.mark.parametrize("case", EDGE)
def test_edges(spark, case):
    data, d, m = EDGE[case]
    dims = tuple(f"d{i}" for i in range(d))
    df = spark.createDataFrame(data, ", ".join(f"{c} long" for c in dims))
    for name in ("kernel", "kernel_heavy", "kernel_heavy_twice", "level", "level_heavy", "external", "external_small", "node", "bottom_up", "bottom_up_level", "folded_tree", "task_tree", "min_chains"):
        assert got(iceberg_cube(df, CubeSpec(dims, m), num_partitions=2, **VARIANTS[name]), dims) == brute(data, d, m), name


@pytest.mark.parametrize("order", ["given", "cardinality_asc", "random:1", "random:2"])
def test_order_does_not_matter(spark, order):
    data, df = table(spark, 5, 200, (8, 5, 4, 3, 2))
    dims = tuple(f"d{i}" for i in range(5))
    want = brute([r[:5] for r in data], 5, 5)
    for name in ("kernel", "level"):
        assert got(iceberg_cube(df, CubeSpec(dims, 5, order=order), num_partitions=3, **VARIANTS[name]), dims) == want


def test_weights_and_limits(spark):
    data, df = table(spark, 6, 150, (5, 4, 3), nulls=False)
    dims, df = ("d0", "d1", "d2"), df.withColumn("w", F.abs("x"))
    want = brute([r[:3] for r in data], 3, 20, weights=[abs(r[3]) for r in data])
    for name in ("kernel", "level", "naive_cube", "bottom_up"):
        assert got(iceberg_cube(df, CubeSpec(dims, 20, weight="w"), num_partitions=2, **VARIANTS[name]), dims) == want
    short = {k: n for k, n in brute([r[:3] for r in data], 3, 4).items() if bin(k[0]).count("1") >= 1}
    for name in VARIANTS:
        assert got(iceberg_cube(df, CubeSpec(dims, 4, max_dims_in_cell=2), num_partitions=2, **VARIANTS[name]), dims) == short, name


def test_wide_codes(spark):
    """Cardinalities whose product is beyond 62 bits are re-ranked."""
    data = [tuple(int(x) for x in np.random.default_rng(i).integers(0, 1 << 40, 7)) for i in range(700)] * 2
    dims = tuple(f"d{i}" for i in range(7))
    df = spark.createDataFrame(data, ", ".join(f"{c} long" for c in dims))
    want = brute(data, 7, 2)
    assert got(iceberg_cube(df, CubeSpec(dims, 2), num_partitions=1), dims) == want


def test_sketches(spark):
    _, df = table(spark, 7, 300, (4, 3))
    spec = CubeSpec(("d0", "d1"), 5, (Measure("u", "distinct_approx", "x"),))
    a = {tuple(r) for r in iceberg_cube(df, spec, strategy="level", num_partitions=2).collect()}
    assert a == {tuple(r) for r in iceberg_cube(df, spec, method="naive_cube").collect()}
    with pytest.raises(ValueError):
        iceberg_cube(df, spec)
    exact = CubeSpec(("d0", "d1"), 5, (Measure("u", "distinct_exact", "x"), Measure("h", "median", "x")))
    assert iceberg_cube(df, exact, method="naive_cube").count() == len(a)
    with pytest.raises(ValueError):
        iceberg_cube(df, exact)


def test_full_cube_and_monotone(example):
    cells = got(full_cube(example, CubeSpec(tuple("abcde"))), tuple("abcde"))
    by = Counter()
    for k, n in cells.items():
        by[k[0]] += n
    assert len(by) == 31 and set(by.values()) == {16}
    for (mask, *values), n in cells.items():
        for i in range(5):
            if not mask >> (4 - i) & 1 and mask | 1 << (4 - i) != 31:
                up = [None if j == i else v for j, v in enumerate(values)]
                assert cells[mask | 1 << (4 - i), *up] >= n


SMALL = {"mode": "external", "memory_mb": 0.001}


def test_external_resumes(spark, example, tmp_path):
    from prefixcube.operators import external
    from prefixcube.sources import scratch

    spec, folder = CubeSpec(tuple("abcde"), 4), str(tmp_path / "s")
    first = got(iceberg_cube(example, spec, scratch=folder, **SMALL), spec.dims)
    assert external.progress(spark, folder) == {"forest": True, "fit": True, "rounds": 4}
    before = (tmp_path / "s/cells/depth=1/_SUCCESS").stat().st_mtime_ns
    scratch.remove(spark, f"{folder}/cells/depth=3")
    assert external.progress(spark, folder)["rounds"] == 3
    assert got(iceberg_cube(example, spec, scratch=folder, **SMALL), spec.dims) == first
    assert (tmp_path / "s/cells/depth=1/_SUCCESS").stat().st_mtime_ns == before  # complete rounds are not made again


def test_external_folder_of_another_run_is_not_used(spark, example, tmp_path):
    folder, rows = str(tmp_path / "s"), [tuple(map(int, x)) for x in EXAMPLE]
    for spec in (CubeSpec(tuple("abcde"), 4), CubeSpec(tuple("abcde"), 2), CubeSpec(tuple("abc"), 2), CubeSpec(tuple("abcde"), 2, max_dims_in_cell=2)):
        want = brute([r[: len(spec.dims)] for r in rows], len(spec.dims), spec.min_support)
        want = {k: n for k, n in want.items() if spec.max_dims_in_cell is None or len(spec.dims) - bin(k[0]).count("1") <= 2}
        assert got(iceberg_cube(example, spec, scratch=folder, **SMALL), spec.dims) == want
    # the same plan over files that have changed
    path, spec = str(tmp_path / "t"), CubeSpec(tuple("abcde"), 2)
    for part in (example, example.where("a <> 3")):
        part.coalesce(1).write.mode("overwrite").parquet(path)
        want = brute([tuple(r) for r in part.collect()], 5, 2)
        assert got(iceberg_cube(spark.read.parquet(path), spec, scratch=folder, **SMALL), spec.dims) == want


def test_ignored_options_are_errors(example):
    spec = CubeSpec(tuple("abcde"), 4)
    for bad in ({"method": "bottom_up", "heavy_threshold": 5}, {"mode": "external", "heavy_threshold": 5}, {"memory_mb": 5}, {"method": "folded_tree", "memory_mb": 5}, {"method": "task_tree", "parallel": "local"}, {"method": "naive_cube", "exchange": "range"}, {"strategy": "node", "parallel": "local"}, {"method": "folded_tree", "strategy": "level"}, {"cover": "forest"}, {"mode": "external", "strategy": "level"}, {"method": "bottom_up", "strategy": "node"}, {"mode": "disk"}, {"support_via": "window"}):
        with pytest.raises(ValueError):
            iceberg_cube(example, spec, **bad)


def test_decimals_stay_decimals(spark):
    from decimal import Decimal

    rng = np.random.default_rng(10)
    data = [(int(rng.integers(4)), int(rng.integers(3)), None if rng.random() < 0.1 else Decimal(int(rng.integers(-(10**12), 10**12))).scaleb(-2), Decimal(int(rng.integers(-(10**17), 10**17))).scaleb(-9), Decimal(int(rng.integers(-99, 99))).scaleb(-1)) for _ in range(300)]
    df = spark.createDataFrame(data, "a int, b int, x decimal(12,2), y decimal(18,9), z decimal(3,1)")
    spec = CubeSpec(("a", "b"), 2, tuple(Measure(f"{fn}_{c}", fn, c) for c in "xyz" for fn in ("sum", "avg", "min", "max", "count")))
    want = iceberg_cube(df, spec, method="naive_cube")
    for options in ({}, {"strategy": "level"}, {"method": "bottom_up"}, {"method": "task_tree", "num_tasks": 3}):
        cells = iceberg_cube(df, spec, **options)
        assert [(f.name, f.dataType) for f in cells.schema] == [(f.name, f.dataType) for f in want.schema]
        assert sorted(map(repr, cells.collect())) == sorted(map(repr, want.collect()))
    with pytest.raises(ValueError):
        iceberg_cube(df.select("a", F.col("x").cast("decimal(30,2)").alias("x")), CubeSpec(("a",), 1, (Measure("s", "sum", "x"),)))


def test_full_cube_by_chains(spark):
    data, df = table(spark, 12, 120, (7, 5, 3, 2))
    dims = tuple(f"d{i}" for i in range(4))
    assert got(full_cube(df, CubeSpec(dims), strategy="chains"), dims) == brute([r[:4] for r in data], 4, 1)


def test_suffixes_are_merged_before_they_travel(spark, sf):
    """Tagged rows are the sum of the distinct suffixes, and 200 partitions are even."""
    from prefixcube.operators import forest
    from prefixcube.plans import metrics, workloads

    w = workloads.lineitem6
    df, spec = w.table(spark, sf), w.spec(measures=())
    want = {j: df.select(*spec.dims[j:]).distinct().count() for j in range(6)}
    found = metrics.exchange_rows(df, spec).collect()
    assert {r.tree: r.merged for r in found} == want and {r.raw for r in found} == {want[0]}
    big = w.table(spark, sf.replace("0.001", "0.1"))
    placed, _ = forest.placed(big, spec, [], forest.Placement(200))
    balance = metrics.arrivals(placed[0]).first()
    assert balance.most < 3 * balance["mean"] and balance.tasks == 200


def test_a_hot_leading_value_is_refined(spark):
    """A third of the rows in one value of every dim: by default it is split, by itself and by its pairs."""
    from prefixcube.operators import forest
    from prefixcube.plans import metrics

    rng = np.random.default_rng(13)
    data = [tuple(0 if hot else int(x) for hot, x in zip(rng.random(4) < 0.4, rng.integers(1, 3000, 4))) for _ in range(30_000)]
    df, spec = spark.createDataFrame(data, "a int, b int, c int, d int"), CubeSpec(tuple("abcd"), 40)
    plain, _ = forest.placed(df, spec, [], forest.Placement(64, heavy_threshold=0))
    split, _ = forest.placed(df, spec, [], forest.Placement(64, heavy_threshold=2000, refinements=2))
    assert metrics.arrivals(split[0]).first().most < 0.6 * metrics.arrivals(plain[0]).first().most
    want = got(iceberg_cube(df, spec, method="naive_cube"), spec.dims)
    for options in ({}, {"heavy_threshold": 2000}, {"heavy_threshold": 500, "refinements": 2}):
        assert got(iceberg_cube(df, spec, num_partitions=8, **options), spec.dims) == want


def test_cells_held_are_bounded():
    """Between two flushes a task holds FLUSH cells and those of one node."""
    from prefixcube.operators import kernel

    rng = np.random.default_rng(14)
    d, n = 7, 20_000
    codes = [rng.integers(0, 12, n) for _ in range(d)]
    for method in ("sweep", "columns", "bottom_up"):
        held = most = total = 0

        def emit(mask, codes, support, parts):
            nonlocal held, most, total
            held, total = held + len(support), total + len(support)
            most = max(most, held)

        run = kernel.Kernel(d, 1, (), (12,) * d, emit=emit)
        node, ones = lattice.root(0, d), np.ones(n, np.int64)
        steps = {"sweep": lambda: run.sweep(node, kernel.relation(node, codes, (12,) * d, ones, [], 0)), "columns": lambda: run.sweep_columns(node, codes, ones, []), "bottom_up": lambda: run.bottom_up(0, codes, ones, [])}[method]()
        for _ in steps:
            if held >= kernel.FLUSH:
                held = 0
        assert total > 5 * kernel.FLUSH and most <= kernel.FLUSH + n * d, method


def test_chunks_are_whole_groups(spark):
    import pyarrow as pa

    from prefixcube.operators.kernel import whole_groups

    rng = np.random.default_rng(15)
    key = np.sort(rng.integers(0, 40, 1000))
    batches = [pa.RecordBatch.from_arrays([pa.array(key[i : i + 37])], names=["k"]) for i in range(0, 1000, 37)]
    found = [t["k"].to_numpy() for t in whole_groups(iter(batches), ["k"], 100)]
    assert np.concatenate(found).tolist() == key.tolist() and len(found) > 5
    assert all(a[-1] != b[0] for a, b in zip(found, found[1:])) and max(map(len, found)) < 100 + 37 + 60
    data, df = table(spark, 16, 300, (9, 4, 3), nulls=True)
    from prefixcube.operators import forest, sweep_kernel

    spec = CubeSpec(("d0", "d1", "d2"), 3)
    rows, _ = forest.placed(df, spec, [], forest.Placement(2, heavy_threshold=0))
    cells = sweep_kernel.kernel_cells(rows[0], spec.dims, [], 3, chunk=5)
    assert got(cells, spec.dims) == brute([r[:3] for r in data], 3, 3)


def test_compared_methods_do_not_run_the_sweep():
    from prefixcube.operators.baselines import folded_tree, task_tree

    for module in (folded_tree, task_tree):
        assert not {"Kernel", "sweep_node_rows", "sweep_kernel"} & set(vars(module))


def test_declarative_cube_moves_rows_once(spark):
    """Groupings of many combinations are made where the rows of their largest dim lie: rows travel once for each placement, not 2**d times."""
    from prefixcube.operators.baselines import naive_cube
    from prefixcube.plans import metrics

    rng = np.random.default_rng(17)
    data = [(int(a), int(b), f"v{c}", int(e)) for a, b, c, e in zip(*(rng.integers(0, k, 3000) for k in (900, 40, 5, 4)))] + [(None, 1, None, 2)] * 9
    df = spark.createDataFrame(data, "a long, b int, c string, e int")
    spec = CubeSpec(("c", "a", "e", "b"), 2, include_apex=True)
    want = brute([(r[2], r[0], r[3], r[1]) for r in data], 4, 2, apex=True)
    for few in (1, 1 << 10, 1 << 20):
        assert got(naive_cube.naive_cube(df, spec, few), spec.dims) == want, few
    short = spec.with_(max_dims_in_cell=2, include_apex=False, measures=(Measure("x", "distinct_exact", "b"), Measure("s", "sum", "a")))
    rows = [sorted(map(repr, naive_cube.naive_cube(df, short, few).collect())) for few in (1, 1 << 20)]
    assert rows[0] == rows[1] and rows[0]
    moved = metrics.traffic(spark, lambda: naive_cube.naive_cube(df, spec, 1 << 10).write.format("noop").mode("overwrite").save())["shuffle_rows"]
    assert moved < 3 * len(data), moved


def test_tasks_share_placed_rows(spark):
    """A task tree's rows travel as the suffix relations do, not once for each task, and are worked on some whole prefixes at a time."""
    from prefixcube.operators import forest
    from prefixcube.operators.baselines import task_tree
    from prefixcube.plans import metrics

    for pinned, kept in ((0, (1, 2, 3, 4)), (1, (0, 2, 3, 4)), (2, (0, 1, 2, 4))):
        for tasks in (1, 3, 8, 16):
            made = sorted((*p, *s) for p, free in task_tree.tasks_of(kept, pinned, 5, tasks) for k in range(len(free) + 1) for s in combinations(free, k))
            assert made == sorted((*kept[: pinned + 1], *s) for k in range(5) for s in combinations(kept[pinned + 1 :], k)), (kept, tasks)
    rng = np.random.default_rng(18)
    columns, n = [rng.integers(0, 30, 4000), rng.integers(0, 5, 4000)], rng.integers(1, 3, 4000)
    found = list(task_tree.slices(columns, n, 40, 500))
    pairs = Counter()
    for a, b, w in zip(*columns, n):
        pairs[a, b] += w
    assert sorted(np.concatenate(found).tolist()) == [i for i in range(4000) if pairs[columns[0][i], columns[1][i]] >= 40]
    seen = [set(zip(columns[0][f], columns[1][f])) for f in found]
    assert len(found) > 3 and sum(map(len, seen)) == len(set.union(*seen)) and max(map(len, found)) < 700
    data = [tuple(int(x) for x in r) for r in zip(*(rng.integers(0, k, 5000) for k in (200, 30, 6, 3)))]
    df, spec = spark.createDataFrame(data, "a int, b int, c int, d int"), CubeSpec(tuple("abcd"), 3)
    assert got(iceberg_cube(df, spec, method="task_tree", num_tasks=8), spec.dims) == brute(data, 4, 3)
    own = task_tree.task_tree(df, spec, [], forest.Placement(3, heavy_threshold=50, refinements=2), 6, 100, 40)
    assert got(own, spec.dims) == brute(data, 4, 3)
    moved = metrics.traffic(spark, lambda: iceberg_cube(df, spec, method="task_tree", num_tasks=8).write.format("noop").mode("overwrite").save())["shuffle_rows"]
    assert moved < 5 * len(data), moved


def test_a_chunk_is_let_go():
    """While a chunk is worked on, nothing else holds its columns."""
    import pyarrow as pa

    from prefixcube.operators.kernel import whole_groups

    before = pa.total_allocated_bytes()
    batches = (pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(i, i + 2), 50_000))], names=["k"]) for i in range(0, 8, 2))
    held = []
    for table in whole_groups(batches, ["k"], 100_000):
        del table
        held.append(pa.total_allocated_bytes() - before)
    assert len(held) == 4 and max(held) <= 900_000, held


def test_codes_of_rows_in_any_order(spark):
    """Rows that arrive in another order at every run, as after a shuffle, draw other ranges; codes are dense and in order all the same."""

    def shuffled(batches):
        for b in batches:
            yield b.sample(frac=1, random_state=np.random.default_rng().integers(1 << 30))

    df = spark.range(60_000).selectExpr("id * 7919 % 30011 AS v").mapInPandas(shuffled, "v long")
    want = sorted(Counter(i * 7919 % 30011 for i in range(60_000)).items(), key=lambda x: (-x[1], x[0]))
    for by in ("freq", "value"):
        found = sorted((r.code, r.value, r.uses) for r in encode.dictionary(df, "v", by).collect())
        assert found == [(i, v, n) for i, (v, n) in enumerate(want if by == "freq" else sorted(want))]


def test_codes(spark):
    data, df = table(spark, 8, 100, (6, 5))
    for by in ("value", "freq"):
        coded, books = encode.encode_dims(df, ("d0", "d1"), by)
        assert sorted(map(str, encode.decode(coded, books).select("d0", "d1", "x").collect())) == sorted(map(str, df.select("d0", "d1", "x").collect()))
        codes = [r.code for r in books["d0"].orderBy("code").collect()]
        assert codes == list(range(len(codes)))
    freq = [r.uses for r in encode.dictionary(df, "d1", "freq").orderBy("code").collect()]
    assert freq == sorted(freq, reverse=True)


def test_plan_of_the_level_sweep(example):
    """One exchange for the base (planned twice, run once), one for the merge, one for the placement; one sort in each round and none more."""
    from prefixcube.operators import forest, sweep_level

    spec = CubeSpec(tuple("abcde"), 4)
    placed = forest.exchange(forest.suffixes(example, spec, []), 4)
    rows = sweep_level.merge_rows(sweep_level.roots(placed, spec.dims, []), spec.dims, [])
    noted = sweep_level.annotate_prefix_support(rows, spec.dims, [])
    child = sweep_level.spawn_children(noted, spec.dims, [], 4)
    plan = child._jdf.queryExecution().sparkPlan().toString() + "\n" + child._jdf.queryExecution().executedPlan().toString()
    executed = plan[plan.index("AdaptiveSparkPlan") :]
    assert executed.count("Exchange") == 4 and executed.count("Sort [") == 1, executed


def test_plan_of_the_kernel(example):
    """Three exchanges: base, merge, placement; the base is exchanged once for both of its uses."""
    cells = iceberg_cube(example, CubeSpec(tuple("abcde"), 4), num_partitions=4)
    assert len(cells.collect()) == GOLDEN[4]
    final = cells._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    assert final.count("ReusedExchange") == 1 and final.count("Exchange") - final.count("ReusedExchange") * 2 == 3 and final.count("MapInArrow") == 1, final
    refined = iceberg_cube(example, CubeSpec(tuple("abcde"), 4), num_partitions=4, heavy_threshold=3)
    assert refined.count() == GOLDEN[4]
    plan = refined._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "CartesianProduct" not in plan


def test_expected_heavy_values(spark):
    """Frequent values of dims whose later dims have many combinations, by sketches; few distinct suffixes are never heavy."""
    from prefixcube.operators import forest
    from prefixcube.operators.order import Statistics, statistics

    df = spark.createDataFrame([(0 if i % 3 == 0 else i, i % 7, None if i % 2 else 1) for i in range(3000)], "a int, b int, c int")
    seen = statistics(df, ("a", "b", "c"), 4)
    assert seen.rows == 3000 and abs(seen.sizes["a"] - 2001) < 200 and seen.sizes["b"] == 7 and seen.sizes["c"] == 2
    assert seen.frequent["a"][0][1] == 1000 and {u for _, u in seen.frequent["c"]} == {1500} and len(seen.frequent["b"]) == 4
    big = Statistics(10**9, {"a": 10**6, "b": 10**7, "c": 3}, {"a": ((5, 3 * 10**8), (6, 10**4)), "b": ((7, 5 * 10**8),), "c": ((8, 4 * 10**8),)})
    assert forest.expected_heavy(big, ("a", "b", "c"), 1000) == [(forest.root_code((0, 1, 2), 0, 3), 5)]
