"""Live probes: loss windows, outages, per-path state and atlas updates with Structured Streaming."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

LATE = "1 hour"


def probes(events: DataFrame) -> DataFrame:
    """(event_id, path, ts, lost, rtt_ms) with event time as TIMESTAMP."""
    return events.select("event_id", (F.col("user_id") % 10).alias("path"), F.col("ts").cast("timestamp").alias("ts"), (F.col("event_type") == "error").alias("lost"), F.col("value").alias("rtt_ms"))


def _loss(grouped) -> DataFrame:
    return grouped.agg(F.count(F.lit(1)).alias("probes"), F.count_if("lost").alias("lost"))


def _flat(df: DataFrame) -> DataFrame:
    return df.select((F.unix_micros("window.start") / 1_000_000).cast("long").alias("start_s"), "path", "probes", "lost")


def tumbling_loss(p: DataFrame, width: str = "6 hours") -> DataFrame:
    """Loss of each path in fixed windows; late probes beyond the watermark are dropped when run as a stream."""
    p = p.withWatermark("ts", LATE) if p.isStreaming else p
    return _flat(_loss(p.groupBy(F.window("ts", width), "path")))


def sliding_loss(p: DataFrame, width: str = "24 hours", every: str = "6 hours") -> DataFrame:
    p = p.withWatermark("ts", LATE) if p.isStreaming else p
    return _flat(_loss(p.groupBy(F.window("ts", width, every), "path")))


def session_outages(p: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Runs of lost probes of a path with no longer gap between them."""
    lost = p.where("lost")
    lost = lost.withWatermark("ts", LATE) if p.isStreaming else lost
    s = lost.groupBy(F.session_window("ts", gap).alias("window"), "path").agg(F.count(F.lit(1)).alias("lost"))
    return s.select((F.unix_micros("window.start") / 1_000_000).cast("long").alias("start_s"), "path", "lost")


def dedup(p: DataFrame) -> DataFrame:
    """Each event once, though it may arrive again within the watermark."""
    return p.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"]) if p.isStreaming else p.dropDuplicates(["event_id"])


def errors_with_views(events: DataFrame, within: str = "INTERVAL 10 MINUTES") -> DataFrame:
    """Errors and the views of the same user shortly before: a stream-stream join bounded by watermarks."""
    e = events.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    a = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    if events.isStreaming:
        a, b = a.withWatermark("ta", LATE), b.withWatermark("tb", LATE)
    return a.join(b, F.expr(f"ua = ub AND tb <= ta AND tb >= ta - {within}")).select("error_id", "view_id")


class PathState(StatefulProcessor):
    """Exponentially weighted loss of a path and whether it is in an outage; with idle_ms idle state expires."""

    ALPHA = 0.125

    def __init__(self, idle_ms: int | None = None):
        self.idle_ms = idle_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("ewma", "loss double, n bigint, open boolean", self.idle_ms)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        loss, n, is_open = self.state.get() if self.state.exists() else (0.0, 0, False)
        frame = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        for lost in frame["lost"]:
            loss = float(lost) if n == 0 else loss + self.ALPHA * (float(lost) - loss)
            n += 1
            is_open = loss > 0.5 if not is_open else loss > 0.25
        self.state.update((loss, n, is_open))
        yield pd.DataFrame({"path": [key[0]], "loss": [loss], "n": [n], "open": [is_open]})

    def close(self) -> None:
        pass


def path_state(p: DataFrame, idle_ms: int | None = None) -> DataFrame:
    """Updates (path, loss, n, open) from a probe stream (needs the RocksDB state store).

    With idle_ms state is kept by processing time: such a stream goes on until it is stopped.
    """
    return p.groupBy("path").transformWithStateInPandas(PathState(idle_ms), "path bigint, loss double, n bigint, open boolean", "Update", "None" if idle_ms is None else "ProcessingTime")


def path_state_batch(p: DataFrame) -> DataFrame:
    """The same in one pass over a bounded table: the fold of every path's ordered probes."""
    step = lambda acc, x: F.struct((F.when(acc["n"] == 0, x["l"]).otherwise(acc["loss"] + PathState.ALPHA * (x["l"] - acc["loss"]))).alias("loss"), (acc["n"] + 1).alias("n"))
    rows = p.groupBy("path").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", F.col("lost").cast("double").alias("l")))).alias("x"))
    return rows.select("path", F.aggregate("x", F.struct(F.lit(0.0).alias("loss"), F.lit(0).cast("long").alias("n")), step).alias("s")).select("path", F.round("s.loss", 6).alias("loss"), "s.n")


def run_once(stream_df: DataFrame, name: str, mode: str, checkpoint: str, path: str | None = None) -> DataFrame:
    """Run everything that is there through a stream (availableNow) into memory or Parquet, and return what came out."""
    spark = stream_df.sparkSession
    w = stream_df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint)
    q = w.format("parquet").option("path", path).start() if path else w.format("memory").queryName(name).start()
    q.awaitTermination()
    return spark.read.parquet(path) if path else spark.table(name)


def apply_deltas(store: str, first: DataFrame, keys: list[str]):
    """A foreachBatch function that applies delta rows (op, keys, values) to the last version of a Parquet atlas that began as `first`.

    Each batch writes the version of its id from the one before, so a repeated batch overwrites the same version: idempotent.
    """
    from routeatlas.operators import delta

    def fold(batch: DataFrame, batch_id: int) -> None:
        old = first if batch_id == 0 else batch.sparkSession.read.parquet(f"{store}/version={batch_id - 1}")
        delta.apply(old, batch, keys).write.mode("overwrite").parquet(f"{store}/version={batch_id}")

    return fold


def upsert(store: str, keys: list[str]):
    """A foreachBatch function that folds (keys, value, batch order) rows into versions of a Parquet atlas.

    Each batch writes a new version numbered by its id, so a repeated batch overwrites the same version: idempotent.
    """

    def fold(batch: DataFrame, batch_id: int) -> None:
        spark: SparkSession = batch.sparkSession
        fresh = batch.groupBy(*keys).agg(F.max(F.struct("ts", "value")).alias("m")).select(*keys, F.col("m.ts").alias("ts"), F.col("m.value").alias("value"))
        if batch_id > 0:
            old = spark.read.parquet(f"{store}/version={batch_id - 1}")
            fresh = old.unionByName(fresh).groupBy(*keys).agg(F.max(F.struct("ts", "value")).alias("m")).select(*keys, F.col("m.ts").alias("ts"), F.col("m.value").alias("value"))
        fresh.write.mode("overwrite").parquet(f"{store}/version={batch_id}")

    return fold
