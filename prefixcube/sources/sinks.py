"""Cubes at rest: parquet with one folder for each cuboid, spread over many files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_cube(cells: DataFrame, path: str, files_per_cuboid: int = 1, rows_per_file: int = 5_000_000, mode: str = "overwrite") -> None:
    """Stripe every cuboid over ``files_per_cuboid`` files at least; large ones take more.

    The stripe is part of the exchange key, so one large cuboid is not one task.
    """
    dims = [c for c in cells.columns if c != "cuboid"]
    stripe = F.pmod(F.xxhash64(*dims), F.lit(files_per_cuboid))
    cells.repartition("cuboid", stripe).write.mode(mode).option("maxRecordsPerFile", rows_per_file).partitionBy("cuboid").parquet(path)


def write_as_made(cells: DataFrame, path: str, rows_per_file: int = 5_000_000, mode: str = "overwrite") -> None:
    """No exchange: every task writes what it made, so a cuboid has as many files as tasks that made some of it."""
    cells.write.mode(mode).option("maxRecordsPerFile", rows_per_file).partitionBy("cuboid").parquet(path)


def read_cube(spark: SparkSession, path: str, cuboid: int | None = None) -> DataFrame:
    """A cube, or one cuboid of it: the filter prunes folders."""
    df = spark.read.parquet(path).withColumn("cuboid", F.col("cuboid").cast("bigint"))
    return df if cuboid is None else df.where(F.col("cuboid") == cuboid)


def register_cube(cells: DataFrame, name: str, buckets: int | None = None) -> None:
    """A temporary view; with ``buckets`` a table bucketed by cuboid."""
    if buckets is None:
        cells.createOrReplaceTempView(name)
    else:
        cells.write.mode("overwrite").bucketBy(buckets, "cuboid").saveAsTable(name)
