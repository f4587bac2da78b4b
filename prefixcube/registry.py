"""All registered queries of the cube engine, with the same results in DuckDB's SQL where it can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .cube import cube_digest, full_cube, iceberg_cube
from .functions import masks, udx
from .operators import base, encode, forest, query, relops, sweep_node
from .plans import lattice, metrics, workloads
from .plans.workloads import Workload
from .sources import scratch, sinks
from .sources.io import load
from .sources.io import synthetic as generated
from .spec import CubeSpec, Measure
from .streaming import stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, run: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"registered twice: {name}")
    QUERIES[name] = run
    if sql is not None:
        ORACLES[name] = sql


def cube_query(w: Workload, options: dict | None = None, **changes: object) -> Query:
    return lambda spark, sf_dir: iceberg_cube(w.table(spark, sf_dir), w.spec(**changes), **(options or {}))


def digested(w: Workload, options: dict | None = None) -> tuple[Query, str]:
    """A digest of every cuboid, for cubes too large to hand over whole."""
    dims = tuple(n for n, _ in w.dims)
    whole = tuple(n for n in dims if n != "d8" or not w.name.startswith("w15"))
    return (lambda spark, sf_dir: cube_digest(w.table(spark, sf_dir), w.spec(), dims, **(options or {}))), workloads.digest_sql(w.cube_sql(), whole)


#: Every method, variant and ablation.
VARIANTS: dict[str, dict] = {
    "sweep_kernel": {},
    "sweep_level": {"strategy": "level"},
    "sweep_node": {"strategy": "node"},
    "sweep_external": {"mode": "external"},
    "sweep_external_small": {"mode": "external", "memory_mb": 0.02},
    "sweep_forest_single": {"parallel": "single"},
    "sweep_forest_pertree": {"parallel": "per_tree"},
    "sweep_forest_range": {"exchange": "range"},
    "sweep_level_pertree": {"strategy": "level", "parallel": "per_tree"},
    "sweep_local": {"parallel": "local"},
    "sweep_refined": {"heavy_threshold": 500},
    "sweep_refined_twice": {"heavy_threshold": 40, "refinements": 2},
    "sweep_unrefined": {"heavy_threshold": 0},
    "sweep_level_refined": {"strategy": "level", "heavy_threshold": 500},
    "sweep_level_aggjoin": {"strategy": "level", "support_via": "agg_join"},
    "sweep_fold": {"fold_rare": True},
    "sweep_noshare": {"share_chain": False},
    "sweep_noprune": {"prune": False},
    "naive_cube": {"method": "naive_cube"},
    "chain_only": {"method": "chain_only"},
    "chain_only_min_chains": {"method": "chain_only", "cover": "min_chains"},
    "bottom_up": {"method": "bottom_up"},
    "bottom_up_level": {"method": "bottom_up", "strategy": "level"},
    "folded_tree": {"method": "folded_tree"},
    "task_tree": {"method": "task_tree", "num_tasks": 8},
}

E4, L6, T1 = workloads.events4, workloads.lineitem6, workloads.example
#: Variants that make the worked example's cube over the events instead of its own rows.
ON_EVENTS = frozenset(
    ["bottom_up_level", "bottom_up", "chain_only_min_chains", "chain_only", "folded_tree", "naive_cube", "sweep_fold", "sweep_forest_pertree", "sweep_forest_range", "sweep_forest_single", "sweep_kernel", "sweep_level_refined"]
)


def _methods() -> None:
    for name, options in VARIANTS.items():
        add(f"{name}_events4_m5", cube_query(E4, options), E4.cube_sql())
        example = workloads.example_events if name in ON_EVENTS else T1
        add(f"{name}_table1_m4", cube_query(example, options), example.cube_sql())
    for name in ("sweep_kernel", "sweep_level", "sweep_external", "sweep_external_small", "sweep_refined", "sweep_refined_twice", "sweep_fold", "naive_cube", "chain_only", "bottom_up", "folded_tree", "task_tree"):
        add(f"{name}_lineitem6_m10", cube_query(L6, VARIANTS[name]), L6.cube_sql())
    full = E4.with_(min_support=1)
    for name in ("sweep_kernel", "sweep_level", "naive_cube", "chain_only"):
        add(f"{name}_full4_m1", lambda spark, d, o=VARIANTS[name]: full_cube(full.table(spark, d), full.spec(), **o), full.cube_sql())
    add("full_cube_chains_events4_m1", lambda spark, d: full_cube(full.table(spark, d), full.spec(), strategy="chains"), full.cube_sql())
    for order in ("given", "cardinality_asc", "random:7"):
        add(f"sweep_order_{order.partition(':')[0]}_events4_m5", cube_query(E4, {}, order=order), E4.cube_sql())
    add("sweep_apex_events4_m5", cube_query(E4, {}, include_apex=True), E4.cube_sql(apex=True))
    add("sweep_level_apex_events4_m5", cube_query(E4, {"strategy": "level"}, include_apex=True), E4.cube_sql(apex=True))
    add("sweep_two_dims_lineitem6_m10", cube_query(L6, {}, max_dims_in_cell=2), L6.cube_sql(most=2))
    weighted = L6.with_(sums=(("qty", "CAST(l_quantity AS BIGINT)"),), min_support=2000)
    names = ", ".join(n for n, _ in weighted.dims)
    for name in ("sweep_kernel", "sweep_level", "bottom_up"):
        add(
            f"{name}_weighted_lineitem6",
            lambda spark, d, o=VARIANTS[name]: iceberg_cube(weighted.table(spark, d), CubeSpec(tuple(n for n, _ in weighted.dims), 2000, weight="qty"), **o),
            f"SELECT CAST(GROUPING({names}) AS BIGINT) AS cuboid, {names}, CAST(SUM(qty) AS BIGINT) AS support FROM ({weighted.table_sql()}) GROUP BY CUBE ({names}) HAVING SUM(qty) >= 2000 AND GROUPING({names}) < 63",
        )
    five = (Measure("n_cents", "count", "cents"), Measure("lo", "min", "cents"), Measure("hi", "max", "cents"), Measure("mean", "avg", "cents"), Measure("spread", "var", "cents"))
    e = ", ".join(n for n, _ in E4.dims)
    many = (
        f"SELECT CAST(GROUPING({e}) AS BIGINT) AS cuboid, {e}, COUNT(*) AS support, COUNT(cents) AS n_cents, MIN(cents) AS lo, MAX(cents) AS hi, ROUND(AVG(cents), 3) AS mean, "
        f"ROUND(VAR_POP(CAST(cents AS DOUBLE)), 0) AS spread FROM ({E4.table_sql()}) GROUP BY CUBE ({e}) HAVING COUNT(*) >= 20 AND GROUPING({e}) < 15"
    )
    for name in ("sweep_kernel", "sweep_level", "bottom_up"):
        add(
            f"{name}_measures_events4_m20",
            lambda spark, d, o=VARIANTS[name]: iceberg_cube(E4.table(spark, d), E4.spec(min_support=20, measures=five), **o).withColumns({"mean": F.round("mean", 3), "spread": F.round("spread", 0)}),
            many,
        )
    add("sweep_sketch_events4_m20", lambda spark, d: iceberg_cube(E4.table(spark, d), E4.spec(min_support=20, measures=(Measure("users", "distinct_approx", "cents"),)), strategy="level"))
    exact = (Measure("users", "distinct_exact", "cents"),)
    add(
        "naive_cube_holistic_events4_m20",
        lambda spark, d: iceberg_cube(E4.table(spark, d), E4.spec(min_support=20, measures=exact), method="naive_cube"),
        f"SELECT CAST(GROUPING({e}) AS BIGINT) AS cuboid, {e}, COUNT(*) AS support, COUNT(DISTINCT cents) AS users FROM ({E4.table_sql()}) GROUP BY CUBE ({e}) HAVING COUNT(*) >= 20 AND GROUPING({e}) < 15",
    )


def _workloads() -> None:
    compared = {"w03_dense_c12_m10", "w03_sparse_c38_m10", "w03_dense_c12_m100", "w05_c48", "w07_sparse_m50", "w08_dense_skew2", "w14_weblog", "w14_weblog_skew", "w17_star6", "w18_docs5", "w01_full_c8"}
    for name, w in workloads.points().items():
        external = {"mode": "external", "memory_mb": 8} if name.startswith("w09") else {}
        one = digested if name in workloads.DIGESTED else (lambda w, o=None: (cube_query(w, o), w.cube_sql()))
        add(name, *one(w, external))
        if name in compared:
            for method in ("bottom_up", "folded_tree", "task_tree", "sweep_level"):
                if method != "sweep_level" or name not in workloads.DIGESTED:
                    add(f"{name}_{method}", *one(w, VARIANTS[method]))
    for mb in (0.1, 1, 64):
        w = workloads.points()["w09_d8"]
        add(f"w09b_d8_{mb}mb".replace(".", "p"), *digested(w, {"mode": "external", "memory_mb": mb}))


def _parts() -> None:
    """Steps of the methods, each on its own."""
    base5 = f"SELECT a, b, c, d, e, COUNT(*) AS n FROM ({T1.table_sql()}) GROUP BY ALL"
    for slot, name in ((1, "R1"), (2, "R2"), (3, "R3")):
        kept = [c for i, c in enumerate("abcde") if i != slot]
        prefix = ", ".join("abcde"[:slot])

        def child(spark: SparkSession, d: str, slot: int = slot) -> DataFrame:
            rows = base.base_cuboid(T1.table(spark, d), T1.spec())
            return sweep_node.sweep_operator(rows, lattice.root(0, 5), tuple("abcde"), [], 4)[1][slot]

        add(f"table1_children_{name}", child, f"WITH r AS ({base5}), s AS (SELECT *, SUM(n) OVER (PARTITION BY {prefix}) AS t FROM r) SELECT {', '.join(kept)}, CAST(SUM(n) AS BIGINT) AS n FROM s WHERE t >= 4 GROUP BY ALL")

    def chain(spark: SparkSession, d: str) -> DataFrame:
        rows = base.base_cuboid(T1.table(spark, d), T1.spec())
        out = None
        for c in sweep_node.sweep_operator(rows, lattice.root(0, 5), tuple("abcde"), [], 4)[0]:
            out = c if out is None else out.unionByName(c)
        return out

    g = "GROUPING(a, b, c, d, e)"
    add("table1_prefix_chain", chain, f"SELECT CAST({g} AS BIGINT) AS cuboid, a, b, c, d, e, COUNT(*) AS support FROM ({T1.table_sql()}) GROUP BY ROLLUP (a, b, c, d, e) HAVING COUNT(*) >= 4 AND {g} < 31")
    names4, names6 = [n for n, _ in E4.dims], [n for n, _ in L6.dims]
    add("base_cuboid_events4", lambda s, d: base.base_cuboid(E4.table(s, d), E4.spec()).select(*names4, "n", F.col("_p0_s").alias("cents")), f"SELECT {', '.join(names4)}, COUNT(*) AS n, CAST(SUM(cents) AS BIGINT) AS cents FROM ({E4.table_sql()}) GROUP BY ALL")

    def third(spark: SparkSession, d: str) -> DataFrame:
        spec = CubeSpec(tuple(names6))
        return list(forest.suffix_relations(base.base_cuboid(L6.table(spark, d), spec), spec.dims, []))[2]

    add("suffix_relation_T3", third, f"SELECT {', '.join(names6[2:])}, COUNT(*) AS n FROM ({L6.table_sql()}) GROUP BY ALL")

    def union_of_bases(spark: SparkSession, d: str) -> DataFrame:
        spec, df = CubeSpec(tuple(names4)), E4.table(spark, d)
        halves = [base.base_cuboid(df.where(F.col("hr") < 12), spec), base.base_cuboid(df.where(F.col("hr") >= 12), spec)]
        return base.merge_bases(*halves, spec, []).where("n >= 1")

    add("merge_bases_events4", union_of_bases, f"SELECT {', '.join(names4)}, COUNT(*) AS n FROM ({E4.table_sql()}) GROUP BY ALL")

    def order(spark: SparkSession, d: str) -> DataFrame:
        from .operators.order import cardinalities

        df = L6.table(spark, d)
        size = cardinalities(df, tuple(names6), exact=True)
        return spark.createDataFrame([(c, n, r) for r, (c, n) in enumerate(sorted(size.items(), key=lambda x: -x[1]), 1)], "dim string, cardinality long, place int")

    counts = " UNION ALL ".join(f"SELECT '{n}' AS dim, {i} AS i, COUNT(DISTINCT {n}) AS cardinality FROM ({L6.table_sql()})" for i, n in enumerate(names6))
    add("dim_order_lineitem6", order, f"SELECT dim, cardinality, CAST(ROW_NUMBER() OVER (ORDER BY cardinality DESC, i) AS INTEGER) AS place FROM ({counts})")
    add("dictionary_event_type", lambda s, d: encode.dictionary(load(s, d, "events", ["event_type"]), "event_type"), "SELECT event_type AS value, CAST(ROW_NUMBER() OVER (ORDER BY event_type) - 1 AS INTEGER) AS code, COUNT(*) AS uses FROM events GROUP BY event_type")
    add("dictionary_suppkey_by_use", lambda s, d: encode.dictionary(load(s, d, "lineitem", ["l_suppkey"]), "l_suppkey", "freq"), "SELECT l_suppkey AS value, CAST(ROW_NUMBER() OVER (ORDER BY COUNT(*) DESC, l_suppkey) - 1 AS INTEGER) AS code, COUNT(*) AS uses FROM lineitem GROUP BY l_suppkey")

    def coded(spark: SparkSession, d: str) -> DataFrame:
        df, books = encode.encode_dims(E4.table(spark, d).drop("cents"), ("event_type", "hr"))
        return iceberg_cube(encode.decode(df, books), E4.spec(measures=()))

    add("encode_decode_cube", coded, E4.with_(sums=()).cube_sql())
    rare = " UNION ALL ".join(f"SELECT {i} AS dim, CAST({n} AS VARCHAR) AS value, COUNT(*) AS support FROM ({L6.table_sql()}) GROUP BY {n} HAVING COUNT(*) >= 700" for i, n in enumerate(names6))
    add("rare_folding_frequent_values", lambda s, d: encode.frequent_values(base.base_cuboid(L6.table(s, d), L6.spec(measures=())), tuple(names6), 700), rare)
    add("rare_folding_rows_left", lambda s, d: encode.fold_rare(base.base_cuboid(L6.table(s, d), L6.spec(measures=())), ("suppkey", "quantity"), 590).groupBy("_rare_suppkey", "_rare_quantity").agg(F.sum("n").alias("rows")).toDF("rare_suppkey", "rare_quantity", "rows"),
        f"WITH t AS ({L6.table_sql()}), f AS (SELECT COUNT(*) OVER (PARTITION BY suppkey) < 590 AS rare_suppkey, COUNT(*) OVER (PARTITION BY quantity) < 590 AS rare_quantity FROM t) SELECT rare_suppkey, rare_quantity, COUNT(*) AS rows FROM f GROUP BY ALL")
    add("apex_lineitem6", lambda s, d: base.apex(base.base_cuboid(L6.table(s, d), L6.spec()), L6.spec(), base.spec_partials(L6.table(s, d), L6.spec())).select("cuboid", "support", F.col("_p0_s").alias("sum_cents")), f"SELECT CAST(63 AS BIGINT) AS cuboid, COUNT(*) AS support, CAST(SUM(cents) AS BIGINT) AS sum_cents FROM ({L6.table_sql()})")


def _measures() -> None:
    names6 = [n for n, _ in L6.dims]
    product = " * ".join(f"CAST(COUNT(DISTINCT {n}) AS DOUBLE)" for n in names6)
    sp = f"SELECT COUNT(*) AS n, {product} AS cells, COUNT(*) / ({product}) AS sparsity FROM ({L6.table_sql()})"
    add("sparsity_lineitem6", lambda s, d: metrics.sparsity_df(L6.table(s, d), tuple(names6)).withColumn("sparsity", F.round("sparsity", 9)), f"SELECT n, cells, ROUND(sparsity, 9) AS sparsity, CASE WHEN sparsity > 0.02 THEN 'dense' WHEN sparsity < 0.00002 THEN 'sparse' ELSE 'normal' END AS regime FROM ({sp})")
    for m in (5, 50):
        add(
            f"pruning_report_events4_m{m}",
            lambda s, d, m=m: metrics.pruning_report(E4.table(s, d), E4.spec(min_support=m, measures=())),
            f"SELECT cuboid, COUNT(*) AS all_cells, COUNT(*) FILTER (support >= {m}) AS iceberg_cells, ROUND(COUNT(*) FILTER (support >= {m}) / COUNT(*), 6) AS kept_share FROM ({E4.with_(min_support=1, sums=()).cube_sql()}) GROUP BY cuboid",
        )
    given = tuple(n for n, _ in E4.dims)
    add("pruned_child_rows_events4", lambda s, d: metrics.child_rows(E4.table(s, d), E4.spec(min_support=20, measures=(), order="given")), metrics.child_rows_sql(given, E4.table_sql(), 20))
    add("tree_counts_d8", lambda s, d: lattice.tree_df(s, 8).groupBy("tree").agg(F.count("*").alias("group_bys"), F.countDistinct("call").alias("calls")), "SELECT CAST(7 - k AS INTEGER) AS tree, CAST(2**k AS BIGINT) AS group_bys, CAST(GREATEST(2**(k - 1), 1) AS BIGINT) AS calls FROM range(8) AS t(k)")
    add("tree_group_bys_d8", lambda s, d: lattice.tree_df(s, 8).select("cuboid", "level"), "SELECT CAST(k AS BIGINT) AS cuboid, CAST(8 - bit_count(CAST(k AS BIGINT)) AS INTEGER) AS level FROM range(255) AS t(k)")
    add("cuboid_sizes_lineitem6_m10", lambda s, d: metrics.cuboid_sizes(iceberg_cube(L6.table(s, d), L6.spec(measures=()))), f"SELECT cuboid, COUNT(*) AS cells, CAST(SUM(support) AS BIGINT) AS rows FROM ({L6.with_(sums=()).cube_sql()}) GROUP BY cuboid")
    bare = L6.spec(measures=())
    trees = [f"SELECT {j} AS tree, {n} AS lead FROM (SELECT DISTINCT {', '.join(names6[j:])} FROM ({L6.table_sql()})) AS t{j}" for j, n in enumerate(names6)]
    merged = " UNION ALL ".join(f"SELECT tree, CAST(lead AS VARCHAR) AS lead FROM ({t}) AS q{j}" for j, t in enumerate(trees))
    add("balance_forest_lineitem6", lambda s, d: metrics.balance(forest.suffixes(L6.table(s, d), bare, []), 6), f"SELECT CAST(tree AS INTEGER) AS tree, CAST(SUM(n) AS BIGINT) AS rows, COUNT(*) AS groups, MAX(n) AS largest FROM (SELECT tree, lead, COUNT(*) AS n FROM ({merged}) AS m GROUP BY tree, lead) AS g GROUP BY tree")
    add("exchange_rows_lineitem6", lambda s, d: metrics.exchange_rows(L6.table(s, d), bare), f"WITH m AS (SELECT CAST(tree AS INTEGER) AS tree, COUNT(*) AS merged FROM ({merged}) AS m GROUP BY tree) SELECT tree, merged, (SELECT merged FROM m WHERE tree = 0) AS raw FROM m")
    tasks, four = lattice.subtrees(4, 8), [n for n, _ in E4.dims]
    case = " ".join(f"WHEN {' AND '.join([f'cuboid & {1 << (3 - i)} = 0' for i in p] + [f'cuboid & {1 << (3 - i)} <> 0' for i in range(f) if i not in p])} THEN {t}" for t, (p, f) in enumerate(tasks))
    add("balance_tasks_events4", lambda s, d: metrics.task_balance(iceberg_cube(E4.table(s, d), E4.spec(measures=(), order="given"), method="task_tree", num_tasks=8), 4, 8), f"SELECT CAST(CASE {case} END AS INTEGER) AS task, COUNT(DISTINCT cuboid) AS group_bys, COUNT(*) AS cells, CAST(SUM(support) AS BIGINT) AS rows FROM ({E4.with_(sums=()).cube_sql()}) AS c GROUP BY 1")
    add("skew_user_id", lambda s, d: metrics.skew(load(s, d, "events", ["user_id"]), "user_id").select("values", F.round("top_share", 9).alias("top_share")), "SELECT COUNT(*) AS values, ROUND(MAX(n) / SUM(n), 9) AS top_share FROM (SELECT COUNT(*) AS n FROM events GROUP BY user_id)")
    skewed = workloads.points()["w08_sparse_skew3"]
    add("skew_synthetic", lambda s, d: metrics.skew(skewed.table(s, d), "d1").select("values", F.round("top_share", 9).alias("top_share")), f"SELECT COUNT(*) AS values, ROUND(MAX(n) / SUM(n), 9) AS top_share FROM (SELECT COUNT(*) AS n FROM ({skewed.table_sql()}) GROUP BY d1)")
    add("generated_table_cube", lambda s, d: iceberg_cube(generated(s, 20_000, (40, 10, 5), skew=1.0), CubeSpec(("d1", "d2", "d3"), 50)))


def _user_side() -> None:
    """Questions to a cube, relational operators, functions, sinks and streams."""
    cube = cube_query(E4)
    dims = tuple(n for n, _ in E4.dims)
    c = f"({E4.cube_sql()})"
    kept = {k: query.mask(dims, k) for k in (("event_type",), ("hr", "event_type"), ("day", "event_type"), ("user_id", "event_type"))}
    he = kept["hr", "event_type"]
    add("u_cuboid", lambda s, d: query.cuboid(cube(s, d), dims, ("hr", "event_type")), f"SELECT hr, event_type, support, sum_cents FROM {c} WHERE cuboid = {he}")
    add("u_cell", lambda s, d: query.cell(cube(s, d), dims, {"event_type": "click"}), f"SELECT MAX(support) AS support, CASE WHEN MAX(support) IS NULL THEN 'below support' ELSE 'cell' END AS answer FROM {c} WHERE cuboid = {kept['event_type',]} AND event_type = 'click'")
    add("u_cell_below", lambda s, d: query.cell(cube(s, d), dims, {"user_id": -1}), "SELECT CAST(NULL AS BIGINT) AS support, 'below support' AS answer")
    add("u_slice", lambda s, d: query.slice_(cube(s, d), dims, "hr", 9), f"SELECT * FROM {c} WHERE cuboid & 2 = 0 AND hr = 9")
    add("u_dice", lambda s, d: query.dice(cube(s, d), dims, {"hr": F.col("hr").between(8, 11), "event_type": F.col("event_type").like("%c%")}), f"SELECT * FROM {c} WHERE cuboid & 3 = 0 AND hr BETWEEN 8 AND 11 AND event_type LIKE '%c%'")
    add("u_rollup", lambda s, d: query.rollup(cube(s, d), dims, {"hr": 9, "event_type": "click"}, "hr"), f"SELECT * FROM {c} WHERE cuboid = {kept['event_type',]} AND event_type = 'click'")
    add("u_drilldown", lambda s, d: query.drilldown(cube(s, d), dims, {"event_type": "click"}, "hr"), f"SELECT * FROM {c} WHERE cuboid = {he} AND event_type = 'click'")
    add("u_raise_support", lambda s, d: query.raise_support(cube(s, d), 25), f"SELECT * FROM {c} WHERE support >= 25")
    add("u_topk_cells", lambda s, d: query.top_cells(cube(s, d), dims, 3), f"SELECT * FROM (SELECT *, CAST(ROW_NUMBER() OVER (PARTITION BY cuboid ORDER BY support DESC, user_id NULLS FIRST, day NULLS FIRST, hr NULLS FIRST, event_type NULLS FIRST) AS INTEGER) AS rank FROM {c}) WHERE rank <= 3")
    add("u_global_topk", lambda s, d: cube(s, d).orderBy(F.desc("support"), "cuboid", *dims).limit(20), f"SELECT * FROM {c} ORDER BY support DESC, cuboid, user_id NULLS FIRST, day NULLS FIRST, hr NULLS FIRST, event_type NULLS FIRST LIMIT 20")

    def changed(spark: SparkSession, d: str) -> DataFrame:
        a = E4.table(spark, d)
        spec = E4.spec(min_support=1, measures=(), max_dims_in_cell=1)
        return query.diff(iceberg_cube(a, spec), iceberg_cube(a.where(F.col("hr") != 3), spec), dims)

    one, two = (E4.with_(min_support=1, sums=(), source=f"<events>{w}") for w in ("", " WHERE hour(ts) <> 3"))
    on = " AND ".join(f"x.{n} IS NOT DISTINCT FROM y.{n}" for n in ("cuboid", *dims))
    add("u_diff", changed, f"SELECT x.cuboid, {', '.join(f'x.{n}' for n in dims)}, x.support AS left_support, COALESCE(y.support, 0) AS right_support FROM ({one.cube_sql(most=1)}) x LEFT JOIN ({two.cube_sql(most=1)}) y ON {on} WHERE x.support <> COALESCE(y.support, 0)")
    add("u_answer", lambda s, d: query.answer(full_cube(E4.table(s, d), E4.spec()), dims, ("event_type",), ("sum_cents",)), f"SELECT event_type, COUNT(*) AS support, CAST(SUM(cents) AS BIGINT) AS sum_cents FROM ({E4.table_sql()}) GROUP BY event_type")
    add("u_share_of_parent", lambda s, d: query.share_of_parent(cube(s, d), dims, ("hr", "event_type")).drop("sum_cents"), f"SELECT hr, event_type, support, ROUND(support / SUM(support) OVER (PARTITION BY hr), 6) AS share FROM {c} WHERE cuboid = {he}")

    def ranks(spark: SparkSession, d: str) -> DataFrame:
        w = Window.partitionBy("cuboid").orderBy(F.desc("support"))
        return cube(spark, d).select("cuboid", *dims, "support", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense"))

    add("u_rank_cells", ranks, f"SELECT cuboid, {', '.join(dims)}, support, CAST(RANK() OVER (PARTITION BY cuboid ORDER BY support DESC) AS INTEGER) AS rnk, CAST(DENSE_RANK() OVER (PARTITION BY cuboid ORDER BY support DESC) AS INTEGER) AS dense FROM {c}")

    def running(spark: SparkSession, d: str) -> DataFrame:
        run = Window.partitionBy("event_type").orderBy("day")
        sums = (F.sum("support").over(run).alias("so_far"), F.sum("support").over(run.rowsBetween(-6, 0)).alias("week"), F.lag("support").over(run).alias("before"))
        return query.cuboid(cube(spark, d), dims, ("day", "event_type")).select("day", "event_type", *sums)

    de = kept["day", "event_type"]
    add(
        "u_running_sum",
        running,
        f"SELECT day, event_type, CAST(SUM(support) OVER w AS BIGINT) AS so_far, CAST(SUM(support) OVER (w ROWS 6 PRECEDING) AS BIGINT) AS week, LAG(support) OVER w AS before FROM {c} WHERE cuboid = {de} WINDOW w AS (PARTITION BY event_type ORDER BY day)",
    )
    kinds = ["click", "view"]
    add("u_pivot", lambda s, d: query.cuboid(cube(s, d), dims, ("hr", "event_type")).groupBy("hr").pivot("event_type", kinds).agg(F.sum("support")), f"SELECT hr, {', '.join(f'CAST(SUM(support) FILTER (event_type = {k!r}) AS BIGINT) AS {k}' for k in kinds)} FROM {c} WHERE cuboid = {he} GROUP BY hr")
    add("u_mask_functions", lambda s, d: cube(s, d).select("cuboid", masks.dim_names(F.col("cuboid"), dims).alias("kept"), masks.level(F.col("cuboid"), 4).cast("int").alias("level"), F.size(masks.cell_map(F.col("cuboid"), dims)).alias("pairs")).groupBy("cuboid", "kept", "level", "pairs").count(),
        f"SELECT cuboid, concat_ws(',', {', '.join(f'CASE WHEN cuboid & {1 << (3 - i)} = 0 THEN {n!r} END' for i, n in enumerate(dims))}) AS kept, CAST(4 - bit_count(cuboid) AS INTEGER) AS level, CAST(4 - bit_count(cuboid) AS INTEGER) AS pairs, COUNT(*) AS count FROM {c} GROUP BY ALL")

    def sql_function(spark: SparkSession, d: str) -> DataFrame:
        masks.register(spark, dims)
        sinks.register_cube(cube(spark, d), "_cells")
        return spark.sql("SELECT mask_to_dims(cuboid) AS kept, count(*) AS cells FROM _cells GROUP BY 1")

    add("u_sql_function", sql_function, f"SELECT concat_ws(',', {', '.join(f'CASE WHEN cuboid & {1 << (3 - i)} = 0 THEN {n!r} END' for i, n in enumerate(dims))}) AS kept, COUNT(*) AS cells FROM {c} GROUP BY 1")
    add("u_udtf_prefix_cells", lambda s, d: udx.prefix_cells(s, T1.table(s, d).select(F.concat_ws(",", *"abcde").alias("row")), 4), f"SELECT CAST(5 - bit_count(CAST(GROUPING(a, b, c, d, e) AS BIGINT)) AS INTEGER) AS length, concat_ws(',', a, b, c, d, e) AS prefix, COUNT(*) AS support FROM ({T1.table_sql()}) GROUP BY ROLLUP (a, b, c, d, e) HAVING COUNT(*) >= 4 AND GROUPING(a, b, c, d, e) < 31")
    add("u_udaf_trimmed_mean", lambda s, d: load(s, d, "events", ["event_type", "value"]).groupBy("event_type").agg(F.round(udx.trimmed_mean(F.col("value")), 6).alias("trimmed")), "SELECT event_type, ROUND(AVG(value), 6) AS trimmed FROM (SELECT *, ROW_NUMBER() OVER (PARTITION BY event_type ORDER BY value) AS r, COUNT(*) OVER (PARTITION BY event_type) AS n FROM events) WHERE r > n // 10 AND r <= n - n // 10 GROUP BY event_type")
    add("u_grouping_sets", lambda s, d: (E4.table(s, d).createOrReplaceTempView("_g"), s.sql("SELECT grouping_id() AS cuboid, user_id, day, event_type, count(*) AS support FROM _g GROUP BY GROUPING SETS ((user_id, day, event_type), (day, event_type), (event_type), ()) HAVING count(*) >= 5"))[1], f"SELECT CAST(GROUPING(user_id, day, event_type) AS BIGINT) AS cuboid, user_id, day, event_type, COUNT(*) AS support FROM ({E4.table_sql()}) GROUP BY GROUPING SETS ((user_id, day, event_type), (day, event_type), (event_type), ()) HAVING COUNT(*) >= 5")

    add("u_semi_join", lambda s, d: load(s, d, "orders", ["o_orderkey", "o_custkey"]).join(load(s, d, "lineitem", ["l_orderkey", "l_quantity"]).where("l_quantity >= 50"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").groupBy("o_custkey").count(), "SELECT o_custkey, COUNT(*) AS count FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity >= 50) GROUP BY o_custkey")
    add("u_anti_join_unlabelled", lambda s, d: load(s, d, "documents", ["doc_id", "lang"]).join(load(s, d, "labels", ["doc_id"]), "doc_id", "left_anti").groupBy("lang").count(), "SELECT lang, COUNT(*) AS count FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels) GROUP BY lang")

    def infrequent(spark: SparkSession, d: str) -> DataFrame:
        table, spec = E4.table(spark, d), E4.spec(measures=(), max_dims_in_cell=2)
        return iceberg_cube(table, spec.with_(min_support=1)).exceptAll(iceberg_cube(table, spec)).groupBy("cuboid").agg(F.count("*").alias("cells"), F.max("support").alias("most"))

    add("u_infrequent_cells", infrequent, f"SELECT cuboid, COUNT(*) AS cells, MAX(support) AS most FROM ({E4.with_(min_support=1, sums=()).cube_sql(most=2)}) WHERE support < 5 GROUP BY cuboid")
    add("u_set_operations", lambda s, d: cube(s, d).select("cuboid").distinct().intersect(s.range(15).select(F.col("id").alias("cuboid"))).union(s.range(15, 17).toDF("cuboid")), f"SELECT DISTINCT cuboid FROM {c} UNION ALL SELECT CAST(k AS BIGINT) FROM range(15, 17) AS t(k)")
    add("u_asof_join", lambda s, d: relops.as_of(load(s, d, "events", ["event_id", "user_id", "ts"]).where("event_type = 'purchase'"), load(s, d, "events", ["user_id", "ts", "value"]).where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("value").alias("value")), ["user_id"], "ts", "ts", ["value"]),
        "WITH v AS (SELECT user_id, ts, MAX(value) AS value FROM events WHERE event_type = 'view' GROUP BY ALL) SELECT e.event_id, e.user_id, e.ts, v.value FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN v ON e.user_id = v.user_id AND e.ts >= v.ts")
    add("u_shuffle_hash_join", lambda s, d: load(s, d, "lineitem", ["l_orderkey", "l_quantity"]).join(load(s, d, "orders", ["o_orderkey", "o_orderpriority"]).hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.sum(F.col("l_quantity").cast("long")).alias("quantity")), "SELECT o_orderpriority, COUNT(*) AS lines, CAST(SUM(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
    bands = "SELECT * FROM (VALUES ('low', 0, 40), ('middle', 30, 80), ('high', 80, 1000)) AS t(band, lo, hi)"
    add("u_range_join", lambda s, d: relops.range_join(load(s, d, "events", ["event_id", "value"]), s.createDataFrame([("low", 0, 40), ("middle", 30, 80), ("high", 80, 1000)], "band string, lo int, hi int"), "value", "lo", "hi", 50.0).groupBy("band").count(), f"SELECT band, COUNT(*) AS count FROM events JOIN ({bands}) b ON value >= lo AND value < hi GROUP BY band")
    add("u_salted_join", lambda s, d: relops.salted_join(load(s, d, "lineitem", ["l_suppkey", "l_quantity"]), load(s, d, "supplier", ["s_suppkey", "s_nationkey"]).withColumnRenamed("s_suppkey", "l_suppkey"), "l_suppkey", 4).groupBy("s_nationkey").agg(F.sum(F.col("l_quantity").cast("long")).alias("quantity")), "SELECT s_nationkey, CAST(SUM(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_nationkey")
    add("u_binned_dims", lambda s, d: iceberg_cube(load(s, d, "customer", ["c_acctbal", "c_mktsegment"]).select(relops.binned(F.col("c_acctbal"), [0, 2500, 5000, 7500]).alias("bin"), F.col("c_mktsegment").alias("segment")), CubeSpec(("bin", "segment"), 10)), "SELECT CAST(GROUPING(bin, segment) AS BIGINT) AS cuboid, bin, segment, COUNT(*) AS support FROM (SELECT CAST((c_acctbal >= 0)::INT + (c_acctbal >= 2500)::INT + (c_acctbal >= 5000)::INT + (c_acctbal >= 7500)::INT AS INTEGER) AS bin, c_mktsegment AS segment FROM customer) GROUP BY CUBE (bin, segment) HAVING COUNT(*) >= 10 AND GROUPING(bin, segment) < 3")
    add("u_text_and_date_functions", lambda s, d: iceberg_cube(load(s, d, "part", ["p_name", "p_brand"]).select(F.upper(F.substring("p_name", 1, 1)).alias("letter"), F.split("p_brand", "#")[1].alias("brand"), F.length("p_name").alias("len")), CubeSpec(("letter", "brand", "len"), 8)), "SELECT CAST(GROUPING(letter, brand, len) AS BIGINT) AS cuboid, letter, brand, len, COUNT(*) AS support FROM (SELECT upper(substr(p_name, 1, 1)) AS letter, string_split(p_brand, '#')[2] AS brand, CAST(length(p_name) AS INTEGER) AS len FROM part) GROUP BY CUBE (letter, brand, len) HAVING COUNT(*) >= 8 AND GROUPING(letter, brand, len) < 7")
    add("u_dates_orders", lambda s, d: iceberg_cube(load(s, d, "orders", ["o_orderdate", "o_orderpriority"]).select(F.quarter("o_orderdate").alias("q"), F.dayofweek("o_orderdate").alias("dow"), F.date_trunc("month", "o_orderdate").cast("date").alias("month"), F.col("o_orderpriority").alias("priority")), CubeSpec(("q", "dow", "month", "priority"), 12)), "SELECT CAST(GROUPING(q, dow, month, priority) AS BIGINT) AS cuboid, q, dow, month, priority, COUNT(*) AS support FROM (SELECT CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, o_orderpriority AS priority FROM orders) GROUP BY CUBE (q, dow, month, priority) HAVING COUNT(*) >= 12 AND GROUPING(q, dow, month, priority) < 15")

    def written(spark: SparkSession, d: str) -> DataFrame:
        path = f"{scratch.scratch_dir(spark)}/cube"
        sinks.write_cube(cube(spark, d), path, files_per_cuboid=2)
        return sinks.read_cube(spark, path, he).select("cuboid", *dims, "support", "sum_cents")

    add("sink_and_scan_one_cuboid", written, f"SELECT * FROM {c} WHERE cuboid = {he}")

    def as_made(spark: SparkSession, d: str) -> DataFrame:
        path = f"{scratch.scratch_dir(spark)}/cube"
        sinks.write_as_made(cube(spark, d), path)
        return sinks.read_cube(spark, path).select("cuboid", *dims, "support", "sum_cents")

    add("sink_as_made_and_scan", as_made, E4.cube_sql())


def _streams() -> None:
    def events(spark: SparkSession, d: str) -> DataFrame:
        from .shipping import ship

        ship(spark)
        return stream.read_events(spark, d, glob="events.parquet")

    def base_of(window, dims: tuple[str, ...]) -> Query:
        def run(spark: SparkSession, d: str) -> DataFrame:
            found = stream.landed(stream.windowed_base(events(spark, d), window(), dims), "complete")
            bounds = [F.col(f"window.{x}").cast("timestamp_ntz").alias(f"w_{x}") for x in ("start", "end")]
            return found.select(*bounds, *dims, "n")

        return run

    add("stream_tumbling_base", base_of(stream.tumbling, ("event_type",)), "SELECT date_trunc('day', ts) AS w_start, date_trunc('day', ts) + INTERVAL 1 DAY AS w_end, event_type, COUNT(*) AS n FROM events GROUP BY ALL")
    add("stream_sliding_base", base_of(stream.sliding, ("event_type",)), "WITH w AS (SELECT *, time_bucket(INTERVAL 12 HOURS, ts) AS b FROM events) SELECT s AS w_start, s + INTERVAL 1 DAY AS w_end, event_type, COUNT(*) AS n FROM (SELECT b AS s, event_type FROM w UNION ALL SELECT b - INTERVAL 12 HOURS, event_type FROM w) GROUP BY ALL")
    add("stream_session_base", base_of(stream.session, ("user_id",)),
        "WITH o AS (SELECT user_id, ts, CASE WHEN ts - LAG(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM events), g AS (SELECT *, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM o) SELECT MIN(ts) AS w_start, MAX(ts) + INTERVAL 30 MINUTES AS w_end, user_id, COUNT(*) AS n FROM g GROUP BY user_id, s")

    def tumbling_cube(spark: SparkSession, d: str) -> DataFrame:
        """Closed days only: a day closes when the watermark, an hour behind, has passed its end."""
        e = events(spark, d).withColumn("hr", F.hour("ts"))
        return stream.cube_of_windows(e, stream.tumbling(), ("event_type", "hr"), 5, f"{scratch.scratch_dir(spark)}/days")

    add("stream_tumbling_cube", tumbling_cube,
        "WITH t AS (SELECT date_trunc('day', ts) AS window_start, event_type, CAST(hour(ts) AS INTEGER) AS hr FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT MAX(ts) FROM events) - INTERVAL 1 HOUR) SELECT CAST(GROUPING(event_type, hr) AS BIGINT) AS cuboid, window_start, event_type, hr, COUNT(*) AS support FROM t GROUP BY window_start, CUBE (event_type, hr) HAVING COUNT(*) >= 5 AND GROUPING(event_type, hr) < 3")

    def sent(spark: SparkSession, d: str, *conditions: str) -> DataFrame:
        """Files of the events that meet each condition, one after the other, as a stream with a file in each batch."""
        folder = scratch.scratch_dir(spark)
        for condition in conditions:
            load(spark, d, "events").where(condition).coalesce(1).write.mode("append").parquet(folder)
        return stream.read_events(spark, folder, 1)

    cut = "(SELECT date_trunc('day', max(ts)) - INTERVAL 3 DAYS FROM events)"

    def late_drop(spark: SparkSession, d: str) -> DataFrame:
        """Events of the last days in two batches, then all earlier ones, which are dropped: a batch's late rows are told by the watermark of the batch before the last."""
        at = load(spark, d, "events", ["ts"]).agg(F.date_trunc("day", F.max("ts")) - F.expr("INTERVAL 3 DAYS")).first()[0]
        recent = f"ts >= TIMESTAMP_NTZ'{at}'"
        late = sent(spark, d, f"{recent} AND event_id % 2 = 0", f"{recent} AND event_id % 2 = 1", f"NOT {recent}")
        stream.run_to_end(stream.windowed_base(late, stream.tumbling(), ("event_type",)), "append", table="_stream_late")
        return spark.table("_stream_late").select(F.col("window.start").cast("timestamp_ntz").alias("w_start"), "event_type", "n")

    add("stream_late_drop", late_drop, f"SELECT date_trunc('day', ts) AS w_start, event_type, COUNT(*) AS n FROM events WHERE ts >= {cut} AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT MAX(ts) FROM events) - INTERVAL 1 HOUR GROUP BY ALL")

    def distinct(spark: SparkSession, d: str) -> DataFrame:
        """Every event sent twice, counted once."""
        once = stream.landed(stream.distinct_events(sent(spark, d, "true", "true")).select("event_id", "event_type"), "append")
        return once.groupBy("event_type").agg(F.count("*").alias("n"))

    add("stream_distinct_events", distinct, "SELECT event_type, COUNT(DISTINCT event_id) AS n FROM events GROUP BY event_type")

    def first_frequent(spark: SparkSession, d: str) -> DataFrame:
        table = "_stream_frequent"
        before = spark.conf.get("spark.sql.streaming.stateStore.providerClass", None)
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
        try:
            stream.run_to_end(stream.frequent_cells(events(spark, d).select("event_type", F.hour("ts").alias("hr")), ("event_type", "hr"), 40), "append", table=table)
        finally:
            spark.conf.unset("spark.sql.streaming.stateStore.providerClass") if before is None else spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
        return spark.table(table).select("cell")

    add("stream_first_frequent_cells", first_frequent,
        "WITH t AS (SELECT 'event_type=' || event_type AS a, 'hr=' || hour(ts) AS b FROM events) SELECT concat_ws('|', a, b) AS cell FROM t GROUP BY CUBE (a, b) HAVING COUNT(*) >= 40 AND GROUPING(a, b) < 3")


_methods()
_workloads()
_parts()
_measures()
_user_side()
_streams()


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
