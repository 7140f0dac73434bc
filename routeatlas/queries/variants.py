"""Queries of the variants that the evaluation's own tables don't show: splice latency, shared coordinates, nearest entry, planted faults."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.apps import choose
from routeatlas.baselines import simple
from routeatlas.experiments import context
from routeatlas.metrics import paths as M
from routeatlas.operators import asgraph
from routeatlas.operators.traces import outliers
from routeatlas.queries import world_sql as S
from routeatlas.queries.builders import _REL, planted_relations
from routeatlas.queries.evaluation import _coordinates, _detours, _relays, _rtt_estimates, _stacked, rtt_steps
from routeatlas.queries.registry import query


@query("splice_latency", S.SPLICE_LATENCY)
def splice_latency(spark, d):
    """Round-trip latency of the spliced paths against the planted one, pair by pair; no estimate where nothing splices."""
    r = _rtt_estimates(context(spark, d))
    return r.select("src", "dst", *[F.round(c, 6).alias(c) for c in ("real_ms", "splice_ms", "splice_fwd_ms", "splice_back_ms")], F.round(F.abs(F.col("splice_ms") - F.col("real_ms")), 6).alias("error"))


@query("coordinates_by_prefix")
def coordinates_by_prefix(spark, d):
    """Latency errors of own coordinates and of those of one host an AS, which serves hosts that have none."""
    c = context(spark, d)
    state = _coordinates(c)
    spoken = c.clusters.join(state.select(F.col("host").alias("cluster")), "cluster").groupBy("asn").agg(F.min("cluster").alias("representative"))
    shared = c.clusters.join(spoken, "asn").select(F.col("cluster").alias("host"), "representative")
    real = _rtt_estimates(c).select("src", "dst", "real_ms")
    own = simple.coordinate_latency(real, state).withColumn("how", F.lit("own"))
    via = simple.coordinate_latency(real, state, shared).withColumn("how", F.lit("prefix"))
    return M.error_quantiles(own.unionByName(via), "est_ms", "real_ms", ("how",), 20.0)


@query("relay_unpredicted")
def relay_unpredicted(spark, d):
    """How many candidates and calls of the relay queries lack predictions: candidates, calls without any predicted, with fewer than ten, and choices without one."""
    r = _relays(context(spark, d)).withColumn("none", F.col("latency_ms").isNull())
    chosen = choose.relay_two_stage(r).join(r, ["call_id", "relay"]).select("call_id", F.col("none").alias("chosen_none"))
    per = r.groupBy("call_id").agg(F.count(F.lit(1)).alias("n"), F.count_if("none").alias("without")).join(chosen, "call_id", "left")
    return per.agg(
        F.count(F.lit(1)).alias("calls"), F.sum("n").alias("candidates"), F.sum("without").alias("candidates_without"), F.count_if(F.col("without") == F.col("n")).alias("calls_without_any"),
        F.count_if(F.col("n") - F.col("without") < 10).alias("calls_below_ten"), F.count_if("chosen_none").alias("chosen_without"),
    )


@query("detour_nearest_entry")
def detour_nearest_entry(spark, d):
    """Share of failure cases left by the one via whose first leg is quickest, beside the first disjoint via."""
    c = context(spark, d)
    ranked, _, up = _detours(c)
    legs = up.select("src", F.col("via").alias("dst")).distinct()
    first = simple.coordinate_latency(legs, _coordinates(c)).select("src", F.col("dst").alias("via"), F.col("est_ms").alias("l1"))
    entry = choose.nearest_entry(up.select("src", "dst", "via").distinct().join(first, ["src", "via"])).withColumn("k", F.lit(1))
    got = choose.recover(entry.select("src", "dst", "k", "via"), up, 1).withColumn("strategy", F.lit("nearest entry"))
    return got.unionByName(choose.recover(ranked, up, 1).withColumn("strategy", F.lit("disjoint")))


@query("relationships_merged", S.merged("WITH " + _REL[_REL.index("pr AS (") :]))
def relationships_merged(spark, d):
    """How often inferred relationships, then those merged with the true ones of tier-1 ASes, equal the planted kind."""
    c = context(spark, d)
    real = planted_relations(spark, d).select("a", "b", "kind")
    own = c.atlas.data.relationships.select("a", "b", "kind")
    given = real.where("a < 6 and b < 6")
    truth = real.withColumnRenamed("kind", "real")
    share = lambda rel, how: rel.join(truth, ["a", "b"]).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("kind") == F.col("real")).cast("double")), 6).alias("same")).withColumn("how", F.lit(how))
    return share(own, "inferred").unionByName(share(asgraph.merge_external(own, given), "merged"))


@query("outlier_clients")
def outlier_clients(spark, d):
    """Links flagged a client, where every third client is planted as faulty: it skips every second hop and tells tenfold latency."""
    c = context(spark, d)
    faulty = F.pmod(F.dense_rank().over(W.orderBy("src")), F.lit(3)) == 0
    clients = c.validation.select("src").distinct().withColumn("faulty", faulty)
    held = c.validation.select("src").distinct()
    own = c.out_hops().join(held, "src", "left_semi").join(F.broadcast(clients), "src").where("not faulty or pos % 2 = 1")
    own = rtt_steps(own.withColumn("rtt", F.when(F.col("faulty"), 10 * F.col("rtt")).otherwise(F.col("rtt"))))
    flagged = outliers(own, c.atlas.links.where("owner is null"), 8.0).select("src", "u", "v").distinct().groupBy("src").agg(F.count(F.lit(1)).alias("flagged"))
    return clients.join(flagged, "src", "left").select("src", "faulty", F.coalesce("flagged", F.lit(0)).cast("long").alias("flagged"))


_TECHNIQUES = {"full": "full_ms", "splice": "splice_ms", "coordinates": "coord_ms"}


@query("latency_error_common")
def latency_error_common(spark, d):
    """Latency errors over the validation pairs that every technique answers, in both directions."""
    c = context(spark, d)
    both = _rtt_estimates(c).where(" and ".join(f"{x} is not null" for x in _TECHNIQUES.values())).select("src", "dst")
    s = _stacked(c, "real_ms", _TECHNIQUES).join(both, ["src", "dst"], "left_semi")
    return M.error_quantiles(s, "estimate", "real_ms", ("technique",), 20.0)


@query("latency_error_filled")
def latency_error_filled(spark, d):
    """Over all validation pairs: the full predictor with the base predictor in each direction it has no route for, and base alone.

    The filling is our own; `filled` counts the pairs that needed it.
    """
    c = context(spark, d)
    real = _rtt_estimates(c).select("src", "dst", "real_ms")
    full, base = (c.round_trips(p).select("src", "dst", F.col("fwd_ms").alias(f"{p}_fwd"), F.col("back_ms").alias(f"{p}_back")) for p in ("full", "base"))
    met = real.join(full, ["src", "dst"], "left").join(base, ["src", "dst"], "left")
    met = met.withColumns({"filled_ms": F.coalesce("full_fwd", "base_fwd") + F.coalesce("full_back", "base_back"), "base_ms": F.col("base_fwd") + F.col("base_back")})
    needed = F.col("full_fwd").isNull() | F.col("full_back").isNull()
    one = met.select("real_ms", F.explode(F.array(*[F.struct(F.lit(n).alias("technique"), F.col(v).alias("estimate"), w.alias("filled")) for n, v, w in (("full or base", "filled_ms", needed), ("base", "base_ms", F.lit(False)))])).alias("t")).select("real_ms", "t.*")
    counts = one.groupBy("technique").agg(F.count_if("filled").alias("filled"))
    return M.error_quantiles(one, "estimate", "real_ms", ("technique",), 20.0).join(counts, "technique")
