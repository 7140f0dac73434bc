"""Trace normalisation, validity, AS paths and outlier clients."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

def _by():
    return W.partitionBy("trace_id").orderBy("pos")


def normalise(hops: DataFrame) -> DataFrame:
    """Drop unanswered hops (null cluster), collapse repeats, renumber from 1. Other columns of the first of each run stay."""
    answered = hops.where("cluster is not null").withColumn("__before", F.lag("cluster").over(_by()))
    return answered.where(~F.col("__before").eqNullSafe(F.col("cluster"))).drop("__before").withColumn("pos", F.row_number().over(_by()))


def as_hops(hops: DataFrame) -> DataFrame:
    """One row per AS-level hop: consecutive hops of one AS count once, whatever the prepending.

    Hops without an AS are skipped between two hops of the same AS and break the sequence otherwise:
    `gap` marks an AS hop that follows such a break.
    """
    w = W.partitionBy("trace_id").orderBy("pos")
    known = hops.withColumn("__p", F.row_number().over(w)).where("asn is not null")
    marked = known.withColumns({"__before": F.lag("asn").over(w), "__q": F.lag("__p").over(w)})
    kept = marked.where(~F.col("__before").eqNullSafe(F.col("asn")))
    return kept.withColumn("gap", F.coalesce(F.col("__p") - F.col("__q") > 1, F.lit(False))).drop("__before", "__p", "__q").withColumn("apos", F.row_number().over(w))


def collapse(asns: Column) -> Column:
    """The AS path of an array of hops' ASes (array layout): no shuffle, no window."""
    known = F.filter(asns, lambda a: a.isNotNull())
    return F.filter(F.transform(known, lambda a, i: F.when((i == 0) | (F.get(known, i - 1) != a), a)), lambda a: a.isNotNull())


def as_paths(hops: DataFrame) -> DataFrame:
    """(trace_id, as_path) from long-form hops."""
    runs = as_hops(hops).groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("apos", "asn"))).alias("p"))
    return runs.select("trace_id", F.col("p.asn").alias("as_path"))


def wide(hops: DataFrame, *carried: str) -> DataFrame:
    """The array layout: one row per trace with hops array<struct<pos, cluster, asn, ...>>."""
    packed = hops.groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster", "asn", *carried))).alias("hops"))
    return packed


def valid(hops: DataFrame, require_dst: bool = False, reject_as_loops: bool = True) -> DataFrame:
    """Hops of the traces that reach their destination and visit no AS twice."""
    if require_dst:
        reached = hops.groupBy("trace_id").agg(F.max_by("cluster", "pos").alias("end"), F.first("dst").alias("want")).where("end = want")
        hops = hops.join(reached.select("trace_id"), "trace_id", "left_semi")
    if reject_as_loops:
        fine = as_hops(hops).groupBy("trace_id").agg(F.count("asn").alias("n"), F.count_distinct("asn").alias("d")).where("n = d")
        hops = hops.join(fine.select("trace_id"), "trace_id", "left_semi")
    return hops


def outliers(client_hops: DataFrame, links: DataFrame, factor: float = 3.0) -> DataFrame:
    """Client links that nobody else saw and whose latency is far from the usual one between the same two ASes.

    client_hops: hops with asn, rtt_step and src; links: (u, v, as_u, as_v, latency_ms) of others. Flags only.
    """
    w = W.partitionBy("trace_id").orderBy("pos")
    steps = client_hops.select("src", F.col("cluster").alias("u"), F.lead("cluster").over(w).alias("v"), F.col("asn").alias("as_u"), F.lead("asn").over(w).alias("as_v"), F.lead("rtt_step").over(w).alias("ms")).where("v is not null and u <> v")
    usual = links.groupBy("as_u", "as_v").agg(F.median("latency_ms").alias("usual"))
    unseen = steps.join(links.select("u", "v").distinct(), ["u", "v"], "left_anti").join(usual, ["as_u", "as_v"])
    far = (F.col("ms") > factor * F.col("usual")) | (F.col("ms") * factor < F.col("usual"))
    return unseen.where(far).select("src", "u", "v", "ms", "usual")
