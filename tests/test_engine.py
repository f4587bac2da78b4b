"""Measures, sources and sinks, relational operators, streams and the driver contract."""

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from prefixcube import registry
from prefixcube.cube import iceberg_cube
from prefixcube.operators import query, relops
from prefixcube.plans import experiments, metrics, workloads
from prefixcube.sources import io, sinks
from prefixcube.spec import CubeSpec, Measure


def test_spec_checks():
    for bad in ((), ("a", "a")):
        with pytest.raises(ValueError):
            CubeSpec(bad)
    with pytest.raises(ValueError):
        CubeSpec(("a",), 0)
    with pytest.raises(ValueError):
        CubeSpec(("a", "support"))
    with pytest.raises(ValueError):
        Measure("x", "mode", "y")


def test_numbers():
    assert metrics.speedup({1: 8.0, 2: 4.0, 4: 4.0}) == {1: (1, 1), 2: (2, 1), 4: (2, 0.5)}
    assert metrics.stability({"a": [1, 4], "b": [2, 2]}) == {"a": 2, "b": 2}
    assert [metrics.regime(x) for x in (1, 0.001, 1e-6)] == ["dense", "normal", "sparse"] and metrics.spill_ratio(3, 2) == 1.5


def test_sparsity_and_skew(spark):
    df = spark.createDataFrame([(i % 4, i % 2) for i in range(80)] + [(9, 0)] * 20, "a int, b int")
    assert metrics.sparsity(df, ("a", "b")) == 10.0
    assert metrics.sparsity_df(df, ("a", "b")).first().regime == "dense"
    r = metrics.skew(df, "a").first()
    assert r["values"] == 5 and r.top_share == 0.2
    even = metrics.skew(df.where("a < 9"), "a").first()
    assert even.zipf == 0 and even.top_share == 0.25


def test_generator_is_skewed_and_repeatable(spark):
    a = io.synthetic(spark, 3000, (50, 9), skew=2.0, seed=4)
    assert sorted(a.collect()) == sorted(io.synthetic(spark, 3000, (50, 9), skew=2.0, seed=4).repartition(7).collect())
    assert metrics.skew(a, "d1").first().zipf > metrics.skew(io.synthetic(spark, 3000, (50, 9)), "d1").first().zipf + 0.3


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_formats(spark, tmp_path, fmt):
    df = spark.createDataFrame([(1, "a"), (2, None)], "x int, y string")
    writer = df.write.format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(str(tmp_path / fmt))
    assert sorted(io.load_any(spark, str(tmp_path / fmt), fmt, "x int, y string").collect()) == sorted(df.collect())


def test_scan_reads_what_it_needs(spark, sf):
    plan = iceberg_cube(workloads.events4.table(spark, sf), workloads.events4.spec())._jdf.queryExecution().executedPlan().toString()
    schema = plan[plan.index("ReadSchema") :].split("\n")[0]
    assert "props" not in schema and "event_id" not in schema and "user_id" in schema


def test_sink_prunes_folders(spark, sf, tmp_path):
    cells = iceberg_cube(workloads.events4.table(spark, sf), workloads.events4.spec())
    sinks.write_cube(cells, str(tmp_path / "c"), files_per_cuboid=3)
    one = sinks.read_cube(spark, str(tmp_path / "c"), 14)
    assert one.count() == cells.where("cuboid = 14").count() > 0
    assert "PartitionFilters: [isnotnull(cuboid" in one._jdf.queryExecution().executedPlan().toString()
    assert metrics.output_stats(spark, str(tmp_path / "c"), 2.0)["files"] >= cells.select("cuboid").distinct().count()
    sinks.register_cube(cells, "some_cells")
    assert spark.table("some_cells").count() == cells.count()


def test_answer_from_the_smallest_cuboid(spark):
    rng = np.random.default_rng(1)
    df = spark.createDataFrame([(int(a), int(b), int(c)) for a, b, c in rng.integers(0, 4, (300, 3))], "a int, b int, c int")
    full = iceberg_cube(df, CubeSpec(("a", "b", "c")))
    got = {tuple(r) for r in query.answer(full, ("a", "b", "c"), ("c", "a")).collect()}
    assert got == {tuple(r) for r in df.groupBy("c", "a").count().collect()}
    with pytest.raises(ValueError):
        query.cuboid(full, ("a", "b", "c"), ("z",))


def test_as_of_and_ranges(spark):
    left = spark.createDataFrame([(1, 5), (1, 10), (2, 1), (1, 1)], "k int, t int")
    right = spark.createDataFrame([(1, 5, "x"), (1, 9, "y"), (2, 3, "z")], "k int, since int, v string")
    got = {tuple(r) for r in relops.as_of(left, right, ["k"], "t", "since", ["v"]).collect()}
    assert got == {(1, 5, "x"), (1, 10, "y"), (2, 1, None), (1, 1, None)}
    points = spark.range(50).select(F.col("id").alias("x"))
    spans = spark.createDataFrame([(0, 10), (5, 33), (40, 40), (49, 90)], "lo int, hi int")
    pairs = {tuple(r) for r in relops.range_join(points, spans, "x", "lo", "hi", 7.0).select("x", "lo").collect()}
    assert pairs == {(x, lo) for x in range(50) for lo, hi in ((0, 10), (5, 33), (49, 90)) if lo <= x < hi}
    big = spark.createDataFrame([(1, i) for i in range(40)] + [(2, 1)], "k int, i int")
    assert relops.salted_join(big, spark.createDataFrame([(1, "a"), (2, "b")], "k int, n string"), "k", 4).count() == 41


def test_every_figure_has_points():
    assert set(experiments.sequential("0.01")) == {"6a", "6b", "7a", "7b", "8a", "8b", "9a", "9b", "10a", "10b", "11a", "11b", "12a", "12b", "13a", "13b"}
    assert set(experiments.scaling()) == {str(f) for f in range(14, 21)}


def test_registered_points_read_whole_tables(spark, sf):
    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    points = [w for w in workloads.points().values() if w.tables == ("lineitem",)]
    assert {w.name[:3] for w in points} >= {"w02", "w04", "w05"}
    assert [w.name for w in points if w.table(spark, sf).count() != n] == []
    assert [q for q, sql in registry.oracle_sql().items() if "l_orderkey % 10 <" in sql] == []


def test_a_figure_runs(spark, sf):
    w = workloads.synthetic("t", (5,) * 4, 10)
    assert {experiments.measure(spark, w, m, sf)["method"] for m in ("sweep", "sweep_external@0.25")} == {"sweep", "sweep_external@0.25"}


def test_chain_cover_by_sizes():
    from math import comb

    from prefixcube.plans import lattice

    for sizes in ([5, 400, 3], [2, 9, 9, 1000], [1000, 4, 4, 4, 4, 3, 2]):
        d = len(sizes)
        cover = lattice.sized_chains(sizes, 5000)
        assert sorted(tuple(sorted(k)) for c in cover for k in c) == sorted(lattice.kept_of(m, d) for m in range(2**d - 1)) and len(cover) <= comb(d, d // 2)
        assert all(set(a) < set(b) and b[: len(a)] == a for c in cover for a, b in zip(c, c[1:]))
        assert lattice.chain_cost(cover, sizes, 5000) <= lattice.chain_cost(lattice.chains(d), sizes, 5000)
    assert lattice.chain_cost(lattice.sized_chains([1000, 9, 9, 2], 5000), [1000, 9, 9, 2], 5000) < lattice.chain_cost(lattice.chains(4), [1000, 9, 9, 2], 5000)


def test_traffic_and_event_logs(spark, tmp_path):
    found = metrics.traffic(spark, lambda: spark.range(1000).repartition(4, "id").count())
    assert found["shuffle_rows"] >= 1000 and found["shuffle_written"] > 0 and found["spilled"] == 0
    task = '{"Event":"SparkListenerTaskEnd","Task Metrics":{"Disk Bytes Spilled":5,"Shuffle Write Metrics":{"Shuffle Bytes Written":7},"Shuffle Read Metrics":{"Remote Bytes Read":2,"Local Bytes Read":3}}}'
    (tmp_path / "log").mkdir()
    for i in range(2):
        (tmp_path / "log" / f"events_{i}").write_text(f'{{"Event":"SparkListenerJobStart"}}\n{task}\n')
    assert metrics.disk_traffic(spark, str(tmp_path / "log")) == {"spilled": 10, "shuffle_written": 14, "shuffle_read": 10}


def test_shuffle_hash_join(spark, sf):
    df = registry.queries()["u_shuffle_hash_join"](spark, sf)
    df.collect()
    assert "ShuffledHashJoin" in df._jdf.queryExecution().executedPlan().toString()


def test_bucketed_table(spark, sf):
    cells = iceberg_cube(workloads.events4.table(spark, sf), workloads.events4.spec())
    try:
        sinks.register_cube(cells, "bucketed_cells", buckets=3)
        assert spark.table("bucketed_cells").count() == cells.count()
        plan = spark.table("bucketed_cells").groupBy("cuboid").count()._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan.split("== Initial Plan ==")[-1].split("Scan")[0] or "Bucketed: true" in plan
    finally:
        spark.sql("DROP TABLE IF EXISTS bucketed_cells")


def test_engine_without_the_operators(monkeypatch):
    """A library that the training-data operators need is missing: the engine's queries are all there."""
    import sys

    for gone in ("zstandard", "prefixcube.llm"):
        for name in [m for m in sys.modules if m.startswith("prefixcube.llm") or m == "corpus_pipeline"]:
            monkeypatch.delitem(sys.modules, name)
        monkeypatch.setitem(sys.modules, gone, None)
        with pytest.warns(UserWarning):
            assert set(__spark_entry__.queries()) == set(registry.queries())


def test_contract(spark):
    found = __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(found) and set(registry.queries()) <= set(found)
    assert __spark_entry__.entry(spark).count() == 473


@pytest.mark.parametrize("name", ["stream_distinct_events", "stream_session_base"])
def test_streams_land_in_files(spark, sf, name):
    """The rows of a stream are read from files of the executors, not from the driver's memory."""
    files = registry.queries()[name](spark, sf).inputFiles()
    assert files and all(f.endswith(".parquet") and "/batch=" in f for f in files)


@pytest.mark.parametrize("name", sorted(registry.ON_EVENTS))
def test_worked_example_reads_a_table(spark, sf, name):
    """The cubes of five short dims are made from the events, and are those of their SQL."""
    duckdb = pytest.importorskip("duckdb")
    c = duckdb.connect()
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    df, want = registry.queries()[f"{name}_table1_m4"](spark, sf), c.sql(registry.oracle_sql()[f"{name}_table1_m4"])
    assert df.columns == want.columns and [f for f in df.inputFiles() if f.endswith("/events.parquet")]
    assert sorted(map(repr, map(tuple, df.collect()))) == sorted(map(repr, want.fetchall()))


STREAMS = [n for n in registry.queries() if n.startswith("stream_")]


@pytest.mark.parametrize("name", STREAMS + ["u_udtf_prefix_cells", "u_answer", "u_diff", "sink_and_scan_one_cuboid", "rare_folding_frequent_values", "w18_docs5", "w14_weblog_skew", "sweep_refined_events4_m5", "table1_children_R2", "pruned_child_rows_events4", "balance_forest_lineitem6", "exchange_rows_lineitem6", "balance_tasks_events4", "u_shuffle_hash_join", "w15_grid8_m5", "w01_full_c8"])
def test_against_sql(spark, sf, name):
    duckdb = pytest.importorskip("duckdb")
    c = duckdb.connect()
    for t in ("events", "lineitem", "documents", "labels", "region", "nation", "customer", "supplier", "part", "orders"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = registry.queries()[name](spark, sf)
    want = c.sql(registry.oracle_sql()[name])
    order = sorted(df.columns)
    assert order == sorted(want.columns)
    got = [tuple(r[c] for c in order) for r in df.collect()]
    rows = [tuple(r[want.columns.index(c)] for c in order) for r in want.fetchall()]
    assert sorted(map(repr, got)) == sorted(map(repr, rows))
