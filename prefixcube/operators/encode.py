"""Dense integer codes for dim values, and folding of rare values."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources import scratch

FOLD = "folded"


def dictionary(df: DataFrame, dim: str, by: str = "value") -> DataFrame:
    """value, code: dense codes from 0 in the order of values (nulls first) or of falling frequency.

    Values are range-partitioned and parked: the ranges are drawn from a sample,
    which another run over the same values may draw differently, so sizes and
    codes must come from one run.  Each range numbers its own values and adds
    the sizes of the ranges before it, so no task sees all values.
    """
    spark = df.sparkSession
    counts = df.groupBy(F.col(dim).alias("value")).agg(F.count("*").alias("uses"))
    if by not in ("value", "freq"):
        raise ValueError("by is value or freq")
    keys = [F.asc_nulls_first("value")] if by == "value" else [F.desc("uses"), F.asc_nulls_first("value")]
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    folder = f"{scratch.scratch_dir(spark)}/ranges"
    scratch.park(counts.repartitionByRange(parts, *keys).withColumn("part", F.spark_partition_id()), folder)
    ranged = spark.read.schema("value {}, uses long, part int".format(counts.schema["value"].dataType.simpleString())).parquet(folder)
    before, total = [(0, 0)], 0
    for part, n in sorted(tuple(r) for r in ranged.groupBy("part").agg(F.count("*").alias("n")).collect()):
        before.append((part, total))
        total += n
    place = F.row_number().over(Window.partitionBy("part").orderBy(*keys)) - 1
    starts = F.broadcast(spark.createDataFrame(before[1:] or before, "part int, start_ long"))
    return ranged.withColumn("place_", place).join(starts, "part").select("value", (F.col("start_") + F.col("place_")).cast("int").alias("code"), "uses")


def encode_dims(df: DataFrame, dims: tuple[str, ...], by: str = "value") -> tuple[DataFrame, dict[str, DataFrame]]:
    """The dims replaced by codes, and the dictionaries. Joins are null-safe; Spark picks broadcast or shuffle by size."""
    books = {c: dictionary(df, c, by) for c in dims}
    for c, book in books.items():
        own = book.select(F.col("value").alias("_v"), F.col("code").alias("_c"))
        df = df.join(own, F.col(c).eqNullSafe(F.col("_v"))).drop(c, "_v").withColumnRenamed("_c", c)
    return df, books


def decode(df: DataFrame, books: dict[str, DataFrame]) -> DataFrame:
    """Codes back to values; a null code stays null."""
    for c, book in books.items():
        own = book.select(F.col("value").alias("_v"), F.col("code").alias("_c"))
        df = df.join(own, F.col(c) == F.col("_c"), "left").drop(c, "_c").withColumnRenamed("_v", c)
    return df


def frequent_values(base: DataFrame, dims: tuple[str, ...], min_support: int) -> DataFrame:
    """dim, value (as text), support of values with at least ``min_support`` rows; there are at most d * n / m."""
    cells = base.select("n", F.posexplode(F.array(*[F.col(c).cast("string") for c in dims])).alias("dim", "value"))
    return cells.groupBy("dim", "value").agg(F.sum("n").alias("support")).where(F.col("support") >= min_support)


def fold_rare(base: DataFrame, dims: tuple[str, ...], min_support: int) -> DataFrame:
    """For every dim c a flag ``_rare_c``: its value alone lacks the support, so no cell can hold it."""
    for c in dims:
        support = base.groupBy(F.col(c).alias("_v")).agg(F.sum("n").alias("_s")).where(F.col("_s") >= min_support).select("_v", F.lit(False).alias("_ok"))
        base = base.join(support, F.col(c).eqNullSafe(F.col("_v")), "left").withColumn(f"_rare_{c}", F.coalesce("_ok", F.lit(True))).drop("_v", "_ok")
    return base
