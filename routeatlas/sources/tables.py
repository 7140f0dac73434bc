"""The given tables, read with only the columns asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows and bytes (as the optimizer estimates them) a table may have to be broadcast by hint; beyond either Spark's own size rule decides.
BROADCAST_ROWS, BROADCAST_BYTES = 2_000_000, 256_000_000


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.select(*columns) if columns else df


def small(df: DataFrame, bound: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if it has at most `bound` rows of known size, else as it is."""
    if int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) > BROADCAST_BYTES:
        return df
    return F.broadcast(df) if df.limit(bound + 1).count() <= bound else df
