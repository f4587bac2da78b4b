"""What the operators share: folds, shared staging, Arrow rows."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..shipping import ship
from ..sources.scratch import shared_dir

_staged: list[tuple[SparkSession, str]] = []


#: Rows of one Arrow batch: whole texts can be long, and a batch is held by the JVM and the worker.
BATCH_ROWS = "1000"


def prepare(spark: SparkSession) -> None:
    """What every operator needs of a session: the package on the workers, and batches of bounded size."""
    ship(spark)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    prepare(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def fold(doc_id: str, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; a null id falls in fold 0."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % parts, F.lit(0))


def _forget() -> None:
    for spark, path in _staged:
        try:
            jvm = spark.sparkContext._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
        except Exception:  # the session has ended before the interpreter
            return


atexit.register(_forget)


def staged(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it again.

    Cuts the lineage, computes a table that is used twice only once, and
    survives lost executors, since the files are not on their disks.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/staged-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _staged.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def first_hash(text: Column) -> Column:
    return F.xxhash64(text)


def with_text_key(df: DataFrame, text: str, name: str) -> DataFrame:
    """``df`` with a 64-bit key of its text that differs for texts which differ in any of 128 bits.

    The key is the first hash of the text.  Texts whose first hash is that of
    another text too, by a second hash, get a key of both.  Of n texts about
    n**2 / 2**65 are such (300 of 10**11), so they are broadcast.
    """
    one, two = first_hash(F.col(text)), F.xxhash64(F.lit(1), F.col(text))
    both = df.select(one.alias(name), two.alias("_two"))
    clash = staged(both.groupBy(name).agg(F.min("_two").alias("a"), F.max("_two").alias("b")).where("a < b").select(name))
    df = df.withColumn(name, one)
    if clash.isEmpty():
        return df
    marked = df.join(F.broadcast(clash.withColumn("_clash", F.lit(True))), name, "left")
    return marked.withColumn(name, F.when(F.col("_clash"), F.xxhash64(F.col(name), two)).otherwise(F.col(name))).drop("_clash")


def arrow_schema(fields: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(fields)


def rows(fields: T.StructType, columns: dict[str, object], size: int = 10_000) -> Iterator[pa.RecordBatch]:
    """Record batches of at most ``size`` rows from whole columns."""
    schema = arrow_schema(fields)
    arrays = []
    for f in schema:
        c = columns[f.name]
        arrays.append(c.cast(f.type) if isinstance(c, (pa.Array, pa.ChunkedArray)) else pa.array(c, f.type))
    table = pa.Table.from_arrays(arrays, schema=schema)
    yield from table.to_batches(max_chunksize=size)


def struct(text: str) -> T.StructType:
    return T.StructType.fromDDL(text)
