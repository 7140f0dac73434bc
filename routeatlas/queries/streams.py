"""Streaming queries: run to the end of what is there and returned as tables."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from routeatlas.functions.lineage import shared_folder
from routeatlas.queries.registry import query
from routeatlas.streaming import probes as S


def _stream(spark, d):
    path = f"{d.rstrip('/')}/events.parquet"
    return spark.readStream.schema(spark.read.parquet(path).schema).parquet(f"{path}*")


def _folder(spark, kind: str) -> str:
    return f"{shared_folder(spark).rstrip('/')}/stream-{kind}-{uuid.uuid4().hex}"


def _run(spark, df, mode: str):
    # a memory sink holds results on the driver; these go to Parquet or, where an update mode is needed, to memory and are bounded by paths x windows
    if mode == "append":
        return S.run_once(df, "", mode, _folder(spark, "state"), _folder(spark, "out"))
    return S.run_once(df, f"s{uuid.uuid4().hex}", mode, _folder(spark, "state"))


_WIN = "SELECT CAST(floor(epoch(ts) / 21600) * 21600 AS BIGINT) AS start_s, user_id % 10 AS path, count(*) AS probes, count(*) FILTER (WHERE event_type = 'error') AS lost FROM events GROUP BY ALL"


@query("stream_tumbling_loss", _WIN)
def stream_tumbling_loss(spark, d):
    return _run(spark, S.tumbling_loss(S.probes(_stream(spark, d))), "complete")


@query("batch_tumbling_loss", _WIN)
def batch_tumbling_loss(spark, d):
    return S.tumbling_loss(S.probes(spark.read.parquet(f"{d}/events.parquet")))


@query("stream_sliding_loss", "SELECT CAST((floor(epoch(ts) / 21600) - k.range) * 21600 AS BIGINT) AS start_s, user_id % 10 AS path, count(*) AS probes, count(*) FILTER (WHERE event_type = 'error') AS lost FROM events, range(4) k GROUP BY ALL")
def stream_sliding_loss(spark, d):
    return _run(spark, S.sliding_loss(S.probes(_stream(spark, d))), "complete")


@query("stream_session_outages", "WITH e AS (SELECT user_id % 10 AS path, ts, event_id FROM events WHERE event_type = 'error'), g AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM e WINDOW w AS (PARTITION BY path ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY path ORDER BY ts, event_id) AS sid FROM g) SELECT CAST(floor(epoch(min(ts))) AS BIGINT) AS start_s, path, count(*) AS lost FROM s GROUP BY path, sid")
def stream_session_outages(spark, d):
    return _run(spark, S.session_outages(S.probes(_stream(spark, d))), "complete")


@query("stream_dedup", "SELECT event_id, user_id % 10 AS path FROM events")
def stream_dedup(spark, d):
    return _run(spark, S.dedup(S.probes(_stream(spark, d))).select("event_id", "path"), "append")


@query("stream_errors_after_views", "SELECT a.event_id AS error_id, b.event_id AS view_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 10 MINUTE WHERE a.event_type = 'error' AND b.event_type = 'view'")
def stream_errors_after_views(spark, d):
    return _run(spark, S.errors_with_views(_stream(spark, d)), "append")


@query("stream_static_regions", "SELECT e.event_id, n.n_name FROM events e JOIN nation n ON e.user_id % 25 = n.n_nationkey WHERE e.event_type = 'error'")
def stream_static_regions(spark, d):
    """Stream-static join: probes with the region of their path."""
    n = spark.read.parquet(f"{d}/nation.parquet").select((F.col("n_nationkey").cast("long")).alias("k"), "n_name")
    e = _stream(spark, d).where("event_type = 'error'").select("event_id", (F.col("user_id") % 25).alias("k"))
    return _run(spark, e.join(F.broadcast(n), "k").select("event_id", "n_name"), "append")


_EWMA = "WITH e AS (SELECT user_id % 10 AS path, ts, event_id, (event_type = 'error')::INT::DOUBLE AS l FROM events), g AS (SELECT path, list(l ORDER BY ts, event_id) AS x, count(*) AS n FROM e GROUP BY path) SELECT path, round(list_reduce(x, lambda a, b: a + 0.125::DOUBLE * (b - a)), 6) AS loss, n FROM g"


@query("state_ewma_batch", _EWMA)
def state_ewma_batch(spark, d):
    """Exponentially weighted loss of each path, as the stateful stream leaves it."""
    return S.path_state_batch(S.probes(spark.read.parquet(f"{d}/events.parquet")))


@query("stream_upsert", "SELECT user_id % 10 AS path, arg_max(value, ts) AS value FROM events WHERE event_type <> 'error' GROUP BY 1")
def stream_upsert(spark, d):
    """Latest RTT of each path, folded batch by batch into versions of a table."""
    store = _folder(spark, "upsert")
    p = S.probes(_stream(spark, d)).where("not lost").select("path", "ts", F.col("rtt_ms").alias("value"))
    q = p.writeStream.foreachBatch(S.upsert(store, ["path"])).trigger(availableNow=True).option("checkpointLocation", _folder(spark, "state")).start()
    q.awaitTermination()
    last = max(int(r[0]) for r in spark.read.parquet(store).select("version").distinct().collect())
    return spark.read.parquet(f"{store}/version={last}").select("path", "value")
