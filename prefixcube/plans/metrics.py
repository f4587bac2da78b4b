"""Cost measures of cubes and runs."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.order import cardinalities
from ..spec import CubeSpec

#: Borders between the dense, the normal and the sparse range, as the reference draws them.
DENSE, SPARSE = 0.02, 0.00002


def timed(make: Callable[[], DataFrame], sink: Callable[[DataFrame], None] | None = None) -> float:
    """Seconds from the call to the last written row; the default sink writes every row to nowhere."""
    began = time.perf_counter()
    df = make()
    (sink or (lambda x: x.write.format("noop").mode("overwrite").save()))(df)
    return time.perf_counter() - began


def speedup(times: dict[int, float]) -> dict[int, tuple[float, float]]:
    """p -> (T(1) / T(p), that over p); the smallest p stands for 1 if 1 is missing."""
    least = min(times)
    one = times[least] * least
    return {p: (one / t, one / t / p) for p, t in sorted(times.items())}


def sparsity(df: DataFrame, dims: tuple[str, ...]) -> float:
    """Rows over the product of cardinalities; larger is denser."""
    product = math.prod(max(1, c) for c in cardinalities(df, dims, exact=True).values())
    return df.count() / product


def sparsity_df(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """n, product of cardinalities, sparsity and regime as one row."""
    counts = df.agg(F.count("*").alias("n"), *[(F.countDistinct(c) + F.max(F.col(c).isNull().cast("int"))).alias(f"_c{i}") for i, c in enumerate(dims)])
    product = F.lit(1.0)
    for i in range(len(dims)):
        product = product * F.col(f"_c{i}")
    counts = counts.select("n", product.alias("cells"), (F.col("n") / product).alias("sparsity"))
    return counts.withColumn("regime", F.when(F.col("sparsity") > DENSE, "dense").when(F.col("sparsity") < SPARSE, "sparse").otherwise("normal"))


def regime(sp: float) -> str:
    return "dense" if sp > DENSE else "sparse" if sp < SPARSE else "normal"


def spill_ratio(small_memory: float, large_memory: float) -> float:
    """Time with little memory over time with much."""
    return small_memory / large_memory


def output_stats(spark: SparkSession, path: str, seconds: float | None = None) -> dict[str, float]:
    """Files, bytes and, with a time, gigabytes in an hour of a cube on any storage that Spark reads."""
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    found, files, size = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listFiles(target, True), 0, 0
    while found.hasNext():
        f = found.next()
        if f.getPath().getName().endswith(".parquet"):
            files, size = files + 1, size + f.getLen()
    out = {"files": files, "bytes": size}
    return out | ({"gb_per_hour": size / 1e9 / seconds * 3600} if seconds else {})


def arrivals(placed: DataFrame) -> DataFrame:
    """tasks, most, mean, ratio of the rows that arrive in the partitions of a placed relation."""
    per = placed.groupBy(F.spark_partition_id().alias("task")).agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("tasks"), F.max("n").alias("most"), F.avg("n").alias("mean"), (F.max("n") / F.avg("n")).alias("ratio"))


def balance(tagged: DataFrame, d: int) -> DataFrame:
    """tree, rows, groups, largest: what every tree of a forest moves, in how many groups, and its largest, which no exchange can split."""
    per = tagged.groupBy("root", "lead").agg(F.count("*").alias("n"))
    tree = F.lit(d) - F.length(F.bin(F.bitwise_not(F.shiftright("root", 6)).bitwiseAND(F.lit((1 << d) - 1))))
    return per.groupBy(tree.cast("int").alias("tree")).agg(F.sum("n").alias("rows"), F.count("*").alias("groups"), F.max("n").alias("largest"))


def task_balance(cells: DataFrame, d: int, tasks: int) -> DataFrame:
    """task, group_bys, cells, rows of the subtrees that a task-tree cube of ``tasks`` tasks makes."""
    from .lattice import subtrees

    task = F.lit(None).cast("int")
    for t, (prefix, free) in enumerate(subtrees(d, tasks)):
        used = sum(1 << (d - 1 - i) for i in prefix)
        barred = sum(1 << (d - 1 - i) for i in range(free) if i not in prefix)
        here = (F.col("cuboid").bitwiseAND(F.lit(used)) == 0) & (F.col("cuboid").bitwiseAND(F.lit(barred)) == barred)
        task = F.when(here, F.lit(t)).otherwise(task)
    return cells.groupBy(task.alias("task")).agg(F.countDistinct("cuboid").alias("group_bys"), F.count("*").alias("cells"), F.sum("support").alias("rows"))


def exchange_rows(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """tree, merged, raw: rows that the placement of a tree moves after merging, and those that unmerged copies of the base would be."""
    from ..operators import forest
    from ..operators.base import spec_partials

    d = len(spec.dims)
    per = balance(forest.suffixes(df, spec.with_(measures=()), spec_partials(df, spec.with_(measures=()))), d).select("tree", F.col("rows").alias("merged"))
    raw = per.where("tree = 0").select(F.col("merged").alias("raw"))
    return per.join(F.broadcast(raw))


def traffic(spark: SparkSession, run: Callable[[], object]) -> dict[str, int]:
    """Bytes and rows that went through exchanges, and bytes spilled, by the stages of the jobs that ``run`` starts."""
    store, none = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0)

    def stages() -> dict[tuple[int, int], object]:
        found = store.stageList(None, False, False, none, None)
        return {(s.stageId(), s.attemptId()): s for s in (found.apply(i) for i in range(found.size()))}

    before = set(stages())
    run()
    fresh = [s for k, s in stages().items() if k not in before]
    return {
        "shuffle_written": sum(s.shuffleWriteBytes() for s in fresh),
        "shuffle_read": sum(s.shuffleReadBytes() for s in fresh),
        "shuffle_rows": sum(s.shuffleWriteRecords() for s in fresh),
        "spilled": sum(s.diskBytesSpilled() for s in fresh),
    }


def exchange_count(df: DataFrame) -> int:
    """Shuffle exchanges in the plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return sum("Exchange " in line and "Broadcast" not in line and "Reused" not in line for line in plan.split("\n"))


def cuboid_sizes(cells: DataFrame) -> DataFrame:
    """cuboid, cells, rows (summed supports)."""
    return cells.groupBy("cuboid").agg(F.count("*").alias("cells"), F.sum("support").alias("rows"))


def pruning_report(df: DataFrame, spec: CubeSpec, **options: object) -> DataFrame:
    """Per cuboid: all cells, iceberg cells, and the share that stays."""
    from ..cube import full_cube

    every = full_cube(df, spec, **options).groupBy("cuboid").agg(F.count("*").alias("all_cells"), F.count_if(F.col("support") >= spec.min_support).alias("iceberg_cells"))
    return every.withColumn("kept_share", F.round(F.col("iceberg_cells") / F.col("all_cells"), 6))


def child_rows(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """depth, rows that reach the nodes of that depth with pruning, and without."""
    from ..operators import forest, sweep_level
    from ..operators.base import spec_partials
    from ..operators.order import order_dims
    from .lattice import rounds

    dims, parts = order_dims(df, spec), spec_partials(df, spec)
    placed = forest.exchange(forest.suffixes(df, spec.with_(dims=dims), parts), int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    found = None
    for prune in (True, False):
        rows = sweep_level.merge_rows(sweep_level.roots(placed, dims, parts), dims, parts)
        for r in range(rounds(len(dims))):
            one = rows.agg(F.count("*").alias("n")).select(F.lit(r).alias("depth"), F.lit(prune).alias("pruned"), "n")
            found = one if found is None else found.unionByName(one)
            if r < rounds(len(dims)) - 1:
                rows = sweep_level.spawn_children(sweep_level.annotate_prefix_support(rows, dims, parts), dims, parts, spec.min_support, prune)
    return found.groupBy("depth").agg(F.max(F.when(F.col("pruned"), F.col("n"))).alias("pruned_rows"), F.max(F.when(~F.col("pruned"), F.col("n"))).alias("unpruned_rows"))


def child_rows_sql(dims: tuple[str, ...], table: str, support: int) -> str:
    """The same counts in SQL, with one relation for each node of the forest; ``dims`` in the order of the sweep."""
    from .lattice import Node, root

    d, relations, sizes = len(dims), [], []
    for prune in (True, False):
        stack: list[tuple[Node, int, str]] = []
        for j in range(d):
            names = ", ".join(dims[j:])
            relations.append(f"{'p' if prune else 'u'}{j} AS (SELECT {names}, COUNT(*) AS n FROM ({table}) AS t GROUP BY {names})")
            stack.append((root(j, d), 0, f"{'p' if prune else 'u'}{j}"))
        while stack:
            node, depth, name = stack.pop()
            sizes.append(f"SELECT {depth} AS depth, {prune} AS pruned, (SELECT COUNT(*) FROM {name}) AS n")
            for slot in node.slots():
                child, prefix = f"{name}_{slot}", ", ".join(dims[i] for i in node.kept[:slot])
                names = ", ".join(dims[i] for i in node.child(slot).kept)
                relations.append(f"{child} AS (SELECT {names}, SUM(n) AS n FROM (SELECT *, SUM(n) OVER (PARTITION BY {prefix}) AS s FROM {name}) AS w WHERE s >= {support if prune else 0} GROUP BY {names})")
                stack.append((node.child(slot), depth + 1, child))
    counts = "MAX(CASE WHEN pruned THEN n END) AS pruned_rows, MAX(CASE WHEN NOT pruned THEN n END) AS unpruned_rows"
    return f"WITH {', '.join(relations)}, c AS ({' UNION ALL '.join(sizes)}), g AS (SELECT depth, pruned, CAST(SUM(n) AS BIGINT) AS n FROM c GROUP BY depth, pruned) SELECT CAST(depth AS INTEGER) AS depth, {counts} FROM g GROUP BY depth"


def stability(times_by_method: dict[str, list[float]]) -> dict[str, float]:
    """For each method the most that it took over the best method, over the points of a sweep."""
    best = [min(t) for t in zip(*times_by_method.values(), strict=True)]
    return {m: max(t / b for t, b in zip(times, best, strict=True)) for m, times in times_by_method.items()}


def skew(df: DataFrame, dim: str) -> DataFrame:
    """values, top_share, zipf: how unevenly a dim's values are used.

    zipf is the slope of log use over log rank (0: even).  Ranks come from the
    distinct use counts, so what is sorted in one place is small.
    """
    uses = df.groupBy(dim).agg(F.count("*").alias("uses"))
    level = uses.groupBy("uses").agg(F.count("*").alias("ties"))
    from pyspark.sql import Window

    ranked = level.withColumn("rank", F.sum("ties").over(Window.orderBy(F.desc("uses"))) - (F.col("ties") - 1) / 2.0)
    fit = ranked.agg(F.sum("ties").alias("values"), (F.max("uses") / F.sum(F.col("uses") * F.col("ties"))).alias("top_share"), F.coalesce(-F.regr_slope(F.log("uses"), F.log("rank")), F.lit(0.0)).alias("zipf"))
    return fit


def disk_traffic(spark: SparkSession, event_log: str) -> dict[str, int]:
    """Spilled and shuffled bytes of a finished run, from its event log: a file or a folder of files, on any storage that Spark reads."""
    metrics = "`Task Metrics`.`Disk Bytes Spilled` spilled, `Task Metrics`.`Shuffle Write Metrics`.`Shuffle Bytes Written` shuffle_written, `Task Metrics`.`Shuffle Read Metrics`.`Remote Bytes Read` remote, `Task Metrics`.`Shuffle Read Metrics`.`Local Bytes Read` near"
    schema = "Event string, `Task Metrics` struct<`Disk Bytes Spilled`: long, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long>, `Shuffle Read Metrics`: struct<`Remote Bytes Read`: long, `Local Bytes Read`: long>>"
    tasks = spark.read.schema(schema).json(event_log).where("Event = 'SparkListenerTaskEnd'").selectExpr(*metrics.split(", "))
    r = tasks.agg(F.sum("spilled").alias("spilled"), F.sum("shuffle_written").alias("shuffle_written"), F.sum(F.coalesce("remote", F.lit(0)) + F.coalesce("near", F.lit(0))).alias("shuffle_read")).first()
    return {k: r[k] or 0 for k in ("spilled", "shuffle_written", "shuffle_read")}
