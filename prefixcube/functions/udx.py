"""User-defined functions: grouped measures and table functions; none is used on a hot path."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql.functions import arrow_udtf, pandas_udf


def trimmed_mean(column: Column) -> Column:
    """Grouped-aggregate example of a measure without mergeable state: the mean without the least and the largest tenth."""

    @pandas_udf("double")
    def body(v: pd.Series) -> float:
        v = v.dropna().sort_values()
        cut = len(v) // 10
        v = v.iloc[cut : len(v) - cut]
        return float(v.mean()) if len(v) else float("nan")

    return body(column)


@arrow_udtf(returnType="length int, prefix string, support bigint")
class PrefixCells:
    """Cells of all prefixes of a table of comma-joined rows: SELECT * FROM prefix_cells(TABLE(t), m).

    Every call of eval takes a batch, so counts are kept until the partition ends.
    """

    def __init__(self) -> None:
        self.counts: dict[tuple[int, str], int] = {}
        self.least = 1

    def eval(self, table: pa.RecordBatch, support: pa.Array):
        self.least = support[0].as_py()
        for row in table.column(0).to_pylist():
            parts = row.split(",")
            for n in range(1, len(parts) + 1):
                key = (n, ",".join(parts[:n]))
                self.counts[key] = self.counts.get(key, 0) + 1
        return iter(())

    def terminate(self):
        out = [(n, p, c) for (n, p), c in self.counts.items() if c >= self.least]
        yield pa.table({"length": pa.array([o[0] for o in out], pa.int32()), "prefix": pa.array([o[1] for o in out], pa.string()), "support": pa.array([o[2] for o in out], pa.int64())})


def register(spark: SparkSession) -> None:
    spark.udtf.register("prefix_cells", PrefixCells)


def prefix_cells(spark: SparkSession, rows: DataFrame, m: int) -> DataFrame:
    """The table function over a one-column table of comma-joined rows, partitioned by their first value."""
    register(spark)
    column = rows.columns[0]
    rows.selectExpr(f"{column} AS row", f"split({column}, ',')[0] AS lead").createOrReplaceTempView("_prefix_rows")
    return spark.sql(f"SELECT * FROM prefix_cells(TABLE(_prefix_rows) PARTITION BY (lead), {int(m)})")
