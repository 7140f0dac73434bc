"""Queries of sketches, Python functions, formats, the client library, streams with restarts, and predictor variants on W3."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.api import PathAtlas
from routeatlas.baselines import simple
from routeatlas.experiments import context
from routeatlas.functions.lineage import shared_folder, written
from routeatlas.metrics import paths as M
from routeatlas.operators import asgraph, delta
from routeatlas.operators import links as L
from routeatlas.operators.traces import as_hops
from routeatlas.plans import predict
from routeatlas.plans.policy import PRESETS
from routeatlas.queries.builders import _HALF, H, PREFIXES, STEPS, _halves, _prefixes, planted_relations
from routeatlas.queries.evaluation import _as_truth
from routeatlas.queries.registry import query
from routeatlas.queries.streams import _EWMA, _folder
from routeatlas.sources import formats
from routeatlas.sources.tables import table
from routeatlas.sources.views import supplier_hops
from routeatlas.streaming import probes as S

# ---- sketches: what they say, as far as it is certain -------------------------------------------


@query("op_theta_sketch", f"{H}, {STEPS}, k AS (SELECT DISTINCT plane, u, v FROM st), b AS (SELECT u, v FROM k WHERE plane = 'TO_DST' INTERSECT SELECT u, v FROM k WHERE plane = 'FROM_SRC') SELECT (SELECT count(*) FROM (SELECT DISTINCT u, v FROM k)) AS links, (SELECT count(*) FROM b) AS in_both, true AS union_close, true AS both_close")
def op_theta_sketch(spark, d):
    """Distinct links of both planes and of their intersection: exact, and whether mergeable theta sketches come within a twentieth."""
    s = L.steps(supplier_hops(spark, d)).select("plane", F.concat_ws("-", "u", "v").alias("k"))
    sk = s.groupBy("plane").agg(F.theta_sketch_agg("k", 14).alias("t")).agg(F.theta_sketch_estimate(F.theta_union_agg("t", 14)).alias("x"), F.theta_sketch_estimate(F.theta_intersection_agg("t")).alias("y"))
    per = s.groupBy("k").agg(F.count_distinct("plane").alias("n")).agg(F.count(F.lit(1)).alias("links"), F.count_if(F.col("n") == 2).alias("in_both"))
    close = lambda est, real: F.abs(F.col(est) - F.col(real)) <= 0.05 * F.col("links")
    return per.crossJoin(sk).select("links", "in_both", close("x", "links").alias("union_close"), close("y", "in_both").alias("both_close"))


@query("op_kll_quantiles", "WITH e AS (SELECT user_id % 10 AS path, value FROM events) SELECT path, count(*) AS n, true AS kll_close, true AS approx_close FROM e WHERE value IS NOT NULL GROUP BY path")
def op_kll_quantiles(spark, d):
    """Probes per path, and whether the ninth decile by a KLL sketch and by the approximate percentile has a rank within 0.05 of 0.9."""
    e = table(spark, d, "events", "user_id", "value").where("value is not null").select((F.col("user_id") % 10).alias("path"), F.col("value").cast("double").alias("value"))
    q = e.groupBy("path").agg(F.count(F.lit(1)).alias("n"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("value"), F.lit(0.9)).alias("kll"), F.percentile_approx("value", 0.9, 1000).alias("approx"))
    met = e.join(F.broadcast(q), "path").groupBy("path", "n").agg(*[F.avg((F.col("value") <= F.col(c)).cast("double")).alias(c) for c in ("kll", "approx")])
    return met.select("path", "n", *[(F.abs(F.col(c) - 0.9) <= 0.05).alias(f"{c}_close") for c in ("kll", "approx")])


@query("op_hll_distinct", f"{H}, {STEPS}, k AS (SELECT DISTINCT u, v FROM st) SELECT count(*) AS links, true AS union_close FROM k")
def op_hll_distinct(spark, d):
    """Distinct links: exact, and whether the union of yearly HLL sketches comes within a twentieth."""
    s = L.steps(supplier_hops(spark, d).withColumn("y", F.year("day")), "y").select("y", F.concat_ws("-", "u", "v").alias("k"))
    est = s.groupBy("y").agg(F.hll_sketch_agg("k", 12).alias("h")).agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("x"))
    return s.agg(F.count_distinct("k").alias("links")).crossJoin(est).select("links", (F.abs(F.col("x") - F.col("links")) <= 0.05 * F.col("links")).alias("union_close"))


# ---- Python functions where built-ins lack the measure --------------------------------------------


def _spread(x: np.ndarray) -> float:
    return float(np.median(np.abs(x - np.median(x))))


@query("udf_scalar_jitter", f"{H}, g AS (SELECT trace_id, list(rtt_step::DOUBLE) AS x FROM hops GROUP BY trace_id) SELECT trace_id, round(list_median(list_transform(x, lambda y: abs(y - list_median(x)))), 6) AS jitter FROM g")
def udf_scalar_jitter(spark, d):
    """Median absolute deviation of each trace's RTT steps: a scalar pandas function over arrays, a batch at a time."""

    @F.pandas_udf("double")
    def jitter(steps: pd.Series) -> pd.Series:
        return steps.map(lambda x: _spread(np.asarray(x, float)))

    g = supplier_hops(spark, d).groupBy("trace_id").agg(F.collect_list(F.col("rtt_step").cast("double")).alias("x"))
    return g.select("trace_id", F.round(jitter("x"), 6).alias("jitter"))


@query("udaf_jitter", f"{H}, m AS (SELECT asn, median(rtt_step::DOUBLE) AS m FROM hops GROUP BY asn) SELECT asn, round(median(abs(rtt_step::DOUBLE - m)), 6) AS jitter FROM hops JOIN m USING (asn) GROUP BY asn")
def udaf_jitter(spark, d):
    """The same measure of each AS as a grouped-aggregate pandas function, over value counts, so a hot AS stays small."""

    @F.pandas_udf("double")
    def spread(v: pd.Series, n: pd.Series) -> float:
        return _spread(np.repeat(v.to_numpy(float), n.to_numpy(np.int64)))

    counts = supplier_hops(spark, d).groupBy("asn", F.col("rtt_step").cast("double").alias("v")).agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("asn").agg(F.round(spread("v", "n"), 6).alias("jitter"))


@query("udaf_cogrouped", f"{H}, s AS (SELECT DISTINCT cluster AS u, lead(cluster) OVER w AS v, year(day) % 2 AS odd FROM hops WINDOW w AS (PARTITION BY trace_id ORDER BY pos)), t AS (SELECT u, v, odd FROM s WHERE v IS NOT NULL AND u <> v), g AS (SELECT u, v, count(DISTINCT odd) AS k FROM t GROUP BY u, v) SELECT u, round(count(*) FILTER (WHERE k = 2) / count(*), 6) AS similarity FROM g GROUP BY u")
def udaf_cogrouped(spark, d):
    """Likeness of each cluster's next clusters in even and odd years: two distinct link sets, cogrouped by cluster."""
    s = L.steps(supplier_hops(spark, d).withColumn("odd", F.year("day") % 2), "odd").select("u", "v", "odd").distinct()

    def alike(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        x, y = set(a["v"]), set(b["v2"])
        return pd.DataFrame({"u": [key[0]], "similarity": [round(len(x & y) / len(x | y), 6)]})

    even, odd = s.where("odd = 0").select("u", "v"), s.where("odd = 1").toDF("u2", "v2", "odd").select("u2", "v2")
    return even.groupBy("u").cogroup(odd.groupBy("u2")).applyInPandas(alike, f"u {s.schema['u'].dataType.simpleString()}, similarity double")


# ---- formats ----------------------------------------------------------------------------------------


@query("source_csv_prefixes", f"WITH {PREFIXES} SELECT len, count(*) AS n, CAST(sum(base) AS BIGINT) AS bases, CAST(sum(asn) AS BIGINT) AS asns FROM pf GROUP BY len")
def source_csv_prefixes(spark, d):
    """Prefix lists written as CSV and read with a fixed schema."""
    path = f"{shared_folder(spark).rstrip('/')}/out-prefixes-{uuid.uuid4().hex}"
    formats.write_prefixes(_prefixes(spark, d), path)
    return formats.read_prefixes(spark, path).groupBy("len").agg(F.count(F.lit(1)).alias("n"), F.sum("base").alias("bases"), F.sum("asn").alias("asns"))


# ---- streams ------------------------------------------------------------------------------------------


@query("stream_state_ewma", _EWMA)
def stream_state_ewma(spark, d):
    """Exponentially weighted loss of each path by the stateful stream, stopped half-way and started again from its checkpoint.

    The earlier half of the probes arrives first; the second run takes only the new files and goes on with the stored state.
    """
    p = S.probes(table(spark, d, "events", "event_id", "ts", "user_id", "event_type", "value"))
    half = p.agg(F.percentile(F.unix_micros("ts"), F.lit(0.5)).alias("m")).first()["m"]
    place, state, out = (_folder(spark, k) for k in ("probes", "state", "ewma"))
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/run={uuid.uuid4().hex}")

    try:
        for part in (F.unix_micros("ts") <= half, F.unix_micros("ts") > half):
            p.where(part).coalesce(1).write.mode("append").parquet(place)
            q = S.path_state(spark.readStream.schema(p.schema).parquet(place)).writeStream.outputMode("update").foreachBatch(keep).trigger(availableNow=True).option("checkpointLocation", state).start()
            q.awaitTermination()
    finally:
        spark.conf.set(key, before)
    last = spark.read.parquet(out).groupBy("path").agg(F.max(F.struct("n", "loss")).alias("m"))
    return last.select("path", F.round("m.loss", 6).alias("loss"), "m.n")


@query("stream_delta", f"WITH {_HALF} SELECT u, v, loss FROM g WHERE odd = 1")
def stream_delta(spark, d):
    """A live atlas: delta rows stream in, day by day, and each batch is applied to the last version of the link losses."""
    prev, cur = (written(x) for x in _halves(spark, d))
    rows = written(delta.diff(prev, cur, ["u", "v"]))
    place, store = _folder(spark, "delta"), _folder(spark, "atlas")
    # links by the parity of u come as two days' deltas
    for day in (0, 1):
        rows.where(F.pmod("u", F.lit(2)) == day).coalesce(1).write.mode("append").parquet(place)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(place)
    q = stream.writeStream.foreachBatch(S.apply_deltas(store, prev, ["u", "v"])).trigger(availableNow=True).option("checkpointLocation", _folder(spark, "state")).start()
    q.awaitTermination()
    last = max(int(r[0]) for r in spark.read.parquet(store).select("version").distinct().collect())
    return spark.read.parquet(f"{store}/version={last}").select("u", "v", "loss")


# ---- the client library -------------------------------------------------------------------------------


@query("query_by_address")
def query_by_address(spark, d):
    """Validation pairs asked by IP address, one /24 a cluster, and some addresses of no prefix: how many are answered, and as the clusters are."""
    c = context(spark, d)
    base = F.col("cluster") * 256
    known = c.clusters.select(base.alias("base"), F.lit(24).alias("len"), "asn", "cluster")
    pairs = c.validation.select((F.col("src") * 256 + 7).alias("src_ip"), (F.col("dst") * 256 + 9).alias("dst_ip"))
    lost = pairs.limit(50).select("src_ip", (F.lit(4_000_000_000) + F.col("dst_ip")).alias("dst_ip")).distinct()
    got = PathAtlas(spark, c.atlas, known.select("base", "len", "asn"), known.select("base", "len", "cluster")).query_ips(pairs.unionByName(lost))
    same = c.round_trips("full").select("src", "dst", F.col("rtt_ms").alias("by_cluster"))
    met = got.join(same, ["src", "dst"], "left").withColumn("same", F.col("rtt_ms").eqNullSafe(F.col("by_cluster")))
    return met.groupBy(F.coalesce("reason", F.when(F.col("rtt_ms").isNull(), "one way").otherwise("answered")).alias("outcome")).agg(F.count(F.lit(1)).alias("pairs"), F.count_if("same").alias("as_by_cluster"))


@query("client_augmentation")
def client_augmentation(spark, d):
    """Accuracy of the held-out sources on the common atlas alone, and after each adds its own traces as a client does."""
    c = context(spark, d)
    held = c.validation.select("src").distinct()
    bare = predict.Atlas(c.atlas.links.join(held.withColumnRenamed("src", "owner"), "owner", "left_anti").select(*c.atlas.links.columns), c.clusters, c.atlas.data)
    own = c.out_hops().join(held, "src", "left_semi")
    out = None
    for name, atlas in (("common", PathAtlas(spark, bare)), ("augmented", PathAtlas(spark, bare).augment(own))):
        one = M.accuracy(written(predict.route(atlas.atlas, c.validation, PRESETS["full"])), c.truth).withColumn("atlas", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("remote_queries")
def remote_queries(spark, d):
    """Pairs asked of a host that holds the atlas: requests come as files of a stream, answers go to a table; all must equal the local ones."""
    c = context(spark, d)
    asked, answers = _folder(spark, "asked"), _folder(spark, "answers")
    pairs = c.validation.withColumn("request", F.xxhash64("src") % 1000)
    for k in (0, 1):
        pairs.where(F.pmod("request", F.lit(2)) == k).coalesce(1).write.mode("append").parquet(asked)
    stream = spark.readStream.schema(pairs.schema).option("maxFilesPerTrigger", 1).parquet(asked)
    q = stream.writeStream.foreachBatch(PathAtlas(spark, c.atlas).serve(answers)).trigger(availableNow=True).option("checkpointLocation", _folder(spark, "state")).start()
    q.awaitTermination()
    local = c.round_trips("full").select("src", "dst", F.col("rtt_ms").alias("local_ms"))
    return spark.read.parquet(answers).join(local, ["src", "dst"]).agg(F.count(F.lit(1)).alias("answers"), F.count_distinct("request").alias("requests"), F.count_if(F.col("rtt_ms").eqNullSafe(F.col("local_ms"))).alias("as_local"))


# ---- variants of the predictor --------------------------------------------------------------------------


def _rows(c, policies: dict, prefixes: tuple[str, ...] = ()) -> DataFrame:
    out = None
    for name, policy in policies.items():
        one = M.accuracy(written(c.answered(policy, name in prefixes)), c.truth).withColumn("variant", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("provider_levels")
def provider_levels(spark, d):
    """Accuracy without the provider check, with provider sets of ASes, and of prefixes (each destination asked as its own)."""
    full = PRESETS["full"]
    return _rows(context(spark, d), {"none": predict.with_fewer(full, providers="none"), "as": predict.with_fewer(full, providers="as"), "prefix": full}, ("prefix",))


@query("policy_variants")
def policy_variants(spark, d):
    """Accuracy of the full predictor with one choice changed each."""
    change = {
        "full": {}, "no_early_exit": {"exit": "none"}, "no_late_exit": {"late_exit": False}, "all_sources_plane": {"from_src_scope": "all"}, "no_planes": {"planes": False}, "undirected": {"directed": False},
        "triples_all_degrees": {"triple_min_degree": 0}, "label_by_next_as": {"label_key": "node_next_as"},
    }
    return _rows(context(spark, d), {k: predict.with_fewer(PRESETS["full"], **v) for k, v in change.items()})


@query("triple_and_preference_variants")
def triple_and_preference_variants(spark, d):
    """Accuracy with triples as observed only (not reversed), and with other ratios for stored preferences; entries of each."""
    c = context(spark, d)
    ap = written(as_hops(c.hops).select("trace_id", "apos", "asn").unionByName(written(c.bgp())))
    data, out = c.atlas.data, None
    made = {"one_way_triples": {"triples": asgraph.triples(ap, symmetric=False)}, **{f"ratio_{r}": {"preferences": asgraph.preferences(ap, float(r))} for r in (1, 3, 10)}}
    for name, tables in made.items():
        tables = {k: written(v) for k, v in tables.items()}
        atlas = predict.Atlas(c.atlas.links, c.clusters, type(data)(**{**data.__dict__, **tables}))
        one = M.accuracy(written(predict.route(atlas, c.validation, PRESETS["full"])), c.truth).withColumn("variant", F.lit(name)).withColumn("entries", F.lit(next(iter(tables.values())).count()))
        out = one if out is None else out.unionByName(one)
    return out


@query("pruned_accuracy")
def pruned_accuracy(spark, d):
    """Accuracy against entries: links that fewer than k traces support are left out of the atlas."""
    c = context(spark, d)
    out = None
    for k in (1, 2, 5, 20):
        kept = c.atlas.links.where(F.col("support") >= k)
        one = M.accuracy(written(predict.route(predict.Atlas(kept, c.clusters, c.atlas.data), c.validation, PRESETS["full"])), c.truth)
        one = one.crossJoin(kept.agg(F.count_distinct("u", "v").alias("links"))).withColumn("least_support", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


@query("as_valley_free_relations")
def as_valley_free_relations(spark, d):
    """The AS-level baseline under three sources of relationships: the atlas's, its own inference without siblings, the planted ones."""
    c = context(spark, d)
    truth = written(_as_truth(c))
    ap = written(as_hops(c.in_hops()).select("trace_id", "apos", "asn").unionByName(written(c.bgp())))
    rels = {"atlas": c.atlas.data.relationships, "own": asgraph.relationships(ap, sibling_votes=1 << 40), "planted": planted_relations(spark, d).select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"), "kind")}
    out = None
    for name, rel in rels.items():
        got, _ = simple.as_valley_free(truth, written(rel))
        one = M.accuracy(got, truth, ("sas", "das")).select("n", "exact", "same_length", "answered").withColumn("relations", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("coordinate_distance", "WITH e AS (SELECT vec_id, embedding FROM embeddings), q AS (SELECT * FROM e WHERE vec_id % 100 = 0) SELECT q.vec_id AS src, e.vec_id AS dst, round(list_distance(q.embedding::DOUBLE[], e.embedding::DOUBLE[]), 6) AS ms FROM q JOIN e ON q.vec_id <> e.vec_id QUALIFY row_number() OVER (PARTITION BY q.vec_id ORDER BY round(list_distance(q.embedding::DOUBLE[], e.embedding::DOUBLE[]), 6), e.vec_id) <= 10")
def coordinate_distance(spark, d):
    """The ten nearest hosts by coordinates of every hundredth host, searched among all others."""
    e = table(spark, d, "embeddings", "vec_id", "embedding")
    q = e.where("vec_id % 100 = 0").select(F.col("vec_id").alias("src"), F.col("embedding").alias("x"))
    p = simple.against_all(e, q, "vec_id").where("src <> vec_id").select("src", F.col("vec_id").alias("dst"), F.round(simple.distance(F.col("x"), F.col("embedding")), 6).alias("ms"))
    return p.withColumn("r", F.row_number().over(W.partitionBy("src").orderBy("ms", "dst"))).where("r <= 10").drop("r")
