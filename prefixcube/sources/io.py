"""Scans."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..shipping import ship


def load(spark: SparkSession, folder: str, table: str, columns: Iterable[str] | None = None) -> DataFrame:
    """A parquet table, with the columns named only."""
    ship(spark)
    df = spark.read.parquet(f"{folder}/{table}.parquet")
    return df.select(*columns) if columns else df


def load_any(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str) -> DataFrame:
    """CSV (with header), JSON, ORC or parquet with an explicit schema."""
    if fmt not in ("csv", "json", "orc", "parquet"):
        raise ValueError(f"no such format {fmt!r}")
    reader = spark.read.schema(schema).format(fmt)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def rows(spark: SparkSession, data: Iterable[tuple], schema: T.StructType | str) -> DataFrame:
    """In-line rows."""
    return spark.createDataFrame(list(data), schema)


def synthetic(spark: SparkSession, n: int, cardinalities: tuple[int, ...], skew: float = 0.0, seed: int = 1) -> DataFrame:
    """n rows of dims d1.. with Zipf-like skew: a value is floor(c * u ** (skew + 1)) of a hashed uniform u.

    Hashing the row number makes the table the same for any partitioning.
    """
    from pyspark.sql import functions as F

    u = [(F.pmod(F.xxhash64("id", F.lit(seed), F.lit(i)), F.lit(1 << 30)) / float(1 << 30)) for i in range(len(cardinalities))]
    dims = [F.least(F.floor(F.pow(x, F.lit(skew + 1)) * c), F.lit(c - 1)).cast("int").alias(f"d{i + 1}") for i, (x, c) in enumerate(zip(u, cardinalities, strict=True))]
    return spark.range(n).select(*dims)
