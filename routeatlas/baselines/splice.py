"""Path splicing: the start of a path out of the source joined to the end of a path into the destination.

Both sides are reduced before they meet. A splice's AS length and latency are sums over the two halves, so
for each (source, cluster) and (destination, cluster) the best half is enough (in the improved form per AS beside the
joint and, as preferences look at it, per first AS beyond the source's); what meets is clusters, not hops times hops.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.sources.tables import small


def _indexed(hops: DataFrame) -> DataFrame:
    """hops with: n_out (ASes up to here), n_in (ASes from here), ms_out, ms_in (RTT halves), prev_as, next_as."""
    up = W.partitionBy("trace_id").orderBy("pos")
    down = W.partitionBy("trace_id").orderBy(F.desc("pos"))
    turn = hops.withColumn("new", (~F.lag("asn").over(up).eqNullSafe(F.col("asn"))).cast("int")).withColumn("end", F.last("rtt").over(up.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
    turn = turn.withColumn("n_out", F.sum("new").over(up)).withColumn("total", F.max("n_out").over(W.partitionBy("trace_id")))
    prev = F.last(F.when(F.col("new") == 1, F.col("before")), ignorenulls=True).over(up)
    turn = turn.withColumn("before", F.lag("asn").over(up)).withColumn("prev_as", prev)
    turn = turn.withColumn("after", F.lead("asn").over(up))
    nxt = F.last(F.when(F.col("after") != F.col("asn"), F.col("after")), ignorenulls=True).over(down)
    turn = turn.withColumn("next_as", F.when(F.col("n_out") < F.col("total"), nxt))
    return turn.select("trace_id", "src", "dst", "pos", "cluster", "asn", "n_out", (F.col("total") - F.col("n_out") + 1).alias("n_in"), (F.col("rtt") / 2).alias("ms_out"), ((F.col("end") - F.col("rtt")) / 2).alias("ms_in"), "prev_as", "next_as")


def predict(pairs: DataFrame, out_hops: DataFrame, in_hops: DataFrame, triples: DataFrame | None = None, prefs: DataFrame | None = None) -> DataFrame:
    """(src, dst, as_path, path, n_as, latency_ms): the chosen splice of each pair that has one.

    Plain: fewest ASes, then latency, position, ids. With triples: the ASes before, at and after the joint must be a known
    triple; with preferences, joints of equal length are first ranked by how the source's AS prefers its next AS.
    """
    side_out = ["src", "cluster", "asn"] + (["prev_as"] if triples is not None else [])
    side_in = ["dst", "cluster"] + (["next_as"] if triples is not None else [])
    out = _indexed(out_hops)
    if prefs is not None:
        first = out_hops.join(out_hops.groupBy("trace_id").agg(F.min_by("asn", "pos").alias("home")), "trace_id").where("asn <> home")
        first = first.groupBy("trace_id").agg(F.min_by("asn", "pos").alias("first_as"), F.first("home").alias("home"))
        out = out.join(first, "trace_id", "left")
        side_out += ["home", "first_as"]
    out = out.groupBy(*side_out).agg(F.min(F.struct("n_out", "ms_out", "pos", "trace_id")).alias("o"))
    into = _indexed(in_hops).groupBy(*side_in).agg(F.min(F.struct("n_in", "ms_in", "pos", "trace_id")).alias("i"))
    met = pairs.select("src", "dst").distinct().join(out, "src").join(into, ["dst", "cluster"])
    if triples is not None:
        t = triples.select(F.col("a1").alias("prev_as"), F.col("a2").alias("asn"), F.col("a3").alias("next_as"), F.lit(True).alias("known"))
        met = met.join(small(t), ["prev_as", "asn", "next_as"], "left").where("prev_as is null or next_as is null or known or prev_as = next_as").where("prev_as is null or next_as is null or prev_as <> next_as")
    met = met.withColumn("n_as", F.col("o.n_out") + F.col("i.n_in") - 1).withColumn("latency_ms", F.greatest(F.col("o.ms_out"), F.lit(0.0)) + F.greatest(F.col("i.ms_in"), F.lit(0.0)))
    met = met.withColumn("score", F.lit(0))
    if prefs is not None:
        opts = met.select("src", "dst", "n_as", "home", "first_as").distinct()
        other = opts.withColumnRenamed("first_as", "other")
        p = prefs.select(F.col("a1").alias("home"), F.col("better"), F.col("worse"))
        both = opts.join(other, ["src", "dst", "n_as", "home"]).where("first_as <> other")
        p = small(p)
        both = both.join(p, both["home"].eqNullSafe(p["home"]) & (((F.col("first_as") == F.col("better")) & (F.col("other") == F.col("worse"))) | ((F.col("first_as") == F.col("worse")) & (F.col("other") == F.col("better")))))
        s = both.groupBy("src", "dst", "n_as", "first_as").agg(F.sum(F.when(F.col("first_as") == F.col("better"), -1).otherwise(1)).cast("int").alias("s"))
        met = met.join(s, ["src", "dst", "n_as", "first_as"], "left").withColumn("score", F.coalesce("s", F.lit(0)))
    best = met.groupBy("src", "dst").agg(F.min(F.struct("n_as", "score", "latency_ms", F.col("o.pos").alias("op"), F.col("i.pos").alias("ip"), F.col("o.trace_id").alias("ot"), F.col("i.trace_id").alias("it"))).alias("b"))
    wide = lambda h, n: h.groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster", "asn"))).alias(n)).withColumnRenamed("trace_id", f"{n}_id")
    full = best.join(wide(out_hops, "left"), F.col("b.ot") == F.col("left_id")).join(wide(in_hops, "right"), F.col("b.it") == F.col("right_id"))
    hops = F.concat(F.filter("left", lambda h: h["pos"] <= F.col("b.op")), F.filter("right", lambda h: h["pos"] > F.col("b.ip")))
    from routeatlas.operators.traces import collapse

    full = full.withColumn("hops", hops)
    return full.select("src", "dst", collapse(F.transform("hops", lambda h: h["asn"])).alias("as_path"), F.transform("hops", lambda h: h["cluster"]).alias("path"), F.col("b.n_as").alias("n_as"), F.round("b.latency_ms", 6).alias("latency_ms"))
