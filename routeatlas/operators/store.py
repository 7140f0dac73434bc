"""The atlas bundle: eight datasets written and read together, one directory a day."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Dataset -> sort columns (sorted rows compress well: few middle ASes, near ids).
DATASETS = {
    "links": ("u", "v"), "loss": ("u", "v"), "prefix_cluster": ("dst", "prefix"), "prefix_as": ("base", "len"),
    "degrees": ("asn",), "triples": ("a2", "a1", "a3"), "preferences": ("a1", "better"), "providers": ("asn", "provider"),
}


def write(bundle: dict[str, DataFrame], path: str, day: str) -> None:
    """Each dataset under path/dataset=NAME/day=DAY, zstd Parquet, sorted within partitions. Rewriting a day replaces it."""
    for name, df in bundle.items():
        by = [c for c in DATASETS.get(name, ()) if c in df.columns]
        out = df.repartitionByRange(*by).sortWithinPartitions(*by) if by else df
        out.write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/dataset={name}/day={day}")


def read(spark: SparkSession, path: str, day: str, names: tuple[str, ...] = tuple(DATASETS)) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{path}/dataset={n}/day={day}") for n in names}


def sizes(spark: SparkSession, path: str) -> DataFrame:
    """(dataset, day, bytes) on disk, from the files' lengths alone."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").load(path).select("path", "length")
    part = lambda k: F.regexp_extract("path", f"{k}=([^/]*)", 1)
    return files.groupBy(part("dataset").alias("dataset"), part("day").alias("day")).agg(F.sum("length").alias("bytes"))


def bucketed(links: DataFrame, name: str, buckets: int = 16) -> None:
    """Links as a table bucketed by v, so that relaxation joins on v need no shuffle of the links."""
    links.write.mode("overwrite").bucketBy(buckets, "v").sortBy("v").saveAsTable(name)
