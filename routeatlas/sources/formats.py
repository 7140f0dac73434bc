"""Trace and prefix file formats: nested JSON lines, CSV, plain traceroute text (batch and stream), binary chunks."""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TRACE_JSON = "trace_id bigint, src bigint, dst bigint, hops array<struct<pos: int, cluster: bigint, asn: int, rtt: double>>"
PREFIX_CSV = "base bigint, len int, asn int"
#: One trace in text: a header line 'trace ID from SRC to DST', then '  N  NAME (ADDRESS)  RTT ms' or '  N  *'.
HEADER = re.compile(r"trace (\d+) from (\d+) to (\d+)")
HOP = re.compile(r"\s*(\d+)\s+(?:(\S+) \((\d+)\)\s+([0-9.]+) ms|\*)")
TEXT_SCHEMA = "trace_id bigint, src bigint, dst bigint, pos int, name string, cluster bigint, rtt double"


def read_json(spark: SparkSession, path: str) -> DataFrame:
    """Nested trace logs to long hops."""
    return spark.read.schema(TRACE_JSON).json(path).select("trace_id", "src", "dst", F.inline("hops"))


def write_json(hops: DataFrame, path: str) -> None:
    nested = hops.groupBy("trace_id", "src", "dst").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster", "asn", "rtt"))).alias("hops"))
    nested.write.mode("overwrite").json(path)


def read_prefixes(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(PREFIX_CSV).option("header", True).csv(path)


def write_prefixes(prefixes: DataFrame, path: str) -> None:
    prefixes.select("base", "len", "asn").write.mode("overwrite").option("header", True).csv(path)


def parse(lines: Iterator[str]) -> Iterator[tuple]:
    head = None
    for line in lines:
        if m := HEADER.match(line):
            head = tuple(int(x) for x in m.groups())
        elif head and (m := HOP.match(line)):
            pos, name, cluster, rtt = m.groups()
            yield (*head, int(pos), name, int(cluster) if cluster else None, float(rtt) if rtt else None)


def render(hops: DataFrame) -> DataFrame:
    """(value): traceroute text of each trace, one string a trace; unanswered hops are '*'."""
    line = F.when(F.col("cluster").isNull(), F.concat(F.lit("  "), F.col("pos").cast("string"), F.lit("  *"))).otherwise(
        F.concat(F.lit("  "), F.col("pos").cast("string"), F.lit("  "), F.coalesce("name", F.lit("r")), F.lit(" ("), F.col("cluster").cast("string"), F.lit(")  "), F.col("rtt").cast("string"), F.lit(" ms"))
    )
    packed = hops.withColumn("line", line).groupBy("trace_id", "src", "dst").agg(F.array_sort(F.collect_list(F.struct("pos", "line"))).alias("l"))
    head = F.concat(F.lit("trace "), F.col("trace_id").cast("string"), F.lit(" from "), F.col("src").cast("string"), F.lit(" to "), F.col("dst").cast("string"), F.lit("\n"))
    return packed.select(F.concat(head, F.array_join(F.col("l.line"), "\n")).alias("value"))


class _File(InputPartition):
    def __init__(self, path: str, body: str):
        self.path, self.body = path, body


class TracerouteReader(DataSourceReader):
    """A partition for each file. Files are listed and read through Spark, so any store Spark reads will do."""

    def __init__(self, options: dict):
        self.path = options["path"]

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path}")
        info = store.get_file_info(fs.FileSelector(path, recursive=True))
        self.store = None
        return [_File(i.path, self.path) for i in sorted(info, key=lambda i: i.path) if i.is_file and not i.base_name.startswith((".", "_"))] or [_File("", self.path)]

    def read(self, partition: _File) -> Iterator[tuple]:
        from pyarrow import fs

        if partition.path:
            store, _ = fs.FileSystem.from_uri(partition.body if "://" in partition.body else f"file://{partition.body}")
            with store.open_input_stream(partition.path) as f:
                yield from parse(f.read().decode("utf-8").splitlines())


class TracerouteSource(DataSource):
    """spark.read.format('traceroute').load(path)."""

    @classmethod
    def name(cls) -> str:
        return "traceroute"

    def schema(self) -> str:
        return TEXT_SCHEMA

    def reader(self, schema) -> TracerouteReader:
        return TracerouteReader(self.options)


def explode_text(text: DataFrame) -> DataFrame:
    """Hops of traceroute texts (value) held in a column, by SQL functions alone: works on batch and stream alike."""
    lines = F.split("value", "\n")
    h = F.regexp_extract(F.get(lines, F.lit(0)), HEADER.pattern, 1), F.regexp_extract(F.get(lines, F.lit(0)), HEADER.pattern, 2), F.regexp_extract(F.get(lines, F.lit(0)), HEADER.pattern, 3)
    rows = text.select(h[0].cast("long").alias("trace_id"), h[1].cast("long").alias("src"), h[2].cast("long").alias("dst"), F.explode(F.slice(lines, 2, F.greatest(F.size(lines) - 1, F.lit(0)))).alias("line"))
    part = lambda i: F.nullif(F.regexp_extract("line", r"^\s*(\d+)\s+(?:(\S+) \((\d+)\)\s+([0-9.]+) ms|\*)", i), F.lit(""))
    return rows.select("trace_id", "src", "dst", part(1).cast("int").alias("pos"), part(2).alias("name"), part(3).cast("long").alias("cluster"), part(4).cast("double").alias("rtt"))


def stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """Probe or trace Parquet files as they arrive."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
