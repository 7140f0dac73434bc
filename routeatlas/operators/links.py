"""The link atlas: directed inter-cluster links by plane, with latency and loss."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written

def _by():
    return W.partitionBy("trace_id").orderBy("pos")


def steps(hops: DataFrame, *carried: str) -> DataFrame:
    """Consecutive cluster pairs (u, v) of each trace; carried columns are taken from the later hop."""
    pairs = hops.select(
        "trace_id", "pos", "src", "plane", F.col("cluster").alias("u"), F.col("asn").alias("as_u"), F.lead("cluster").over(_by()).alias("v"), F.lead("asn").over(_by()).alias("as_v"),
        *[F.lead(c).over(_by()).alias(c) for c in carried],
    )
    return pairs.where("v is not null and u <> v")


def extract(hops: DataFrame) -> DataFrame:
    """Distinct directed links with their support: combined on the map side, so only distinct keys are shuffled."""
    return steps(hops).groupBy("u", "v").agg(F.first("as_u").alias("as_u"), F.first("as_v").alias("as_v"), F.count(F.lit(1)).alias("support"))


def by_plane(hops: DataFrame, scope: str = "all") -> DataFrame:
    """Links split into TO_DST and FROM_SRC; with scope 'own' a FROM_SRC link keeps the source it is for (owner)."""
    pairs = steps(hops)
    owner = F.when(F.col("plane") == "FROM_SRC", F.col("src")) if scope == "own" else F.lit(None).cast("long")
    return pairs.withColumn("owner", owner).groupBy("plane", "owner", "u", "v").agg(F.count(F.lit(1)).alias("support"))


def from_arrays(traces: DataFrame) -> DataFrame:
    """Links from the array layout: pairs are zipped inside each row, so the only shuffle is of distinct links."""
    h = F.col("hops")
    pairs = F.zip_with(F.slice(h, 1, F.greatest(F.size(h) - 1, F.lit(0))), F.slice(h, 2, F.greatest(F.size(h) - 1, F.lit(0))), lambda a, b: F.struct(a["cluster"].alias("u"), b["cluster"].alias("v")))
    return traces.select(F.inline(pairs)).where("u <> v").groupBy("u", "v").agg(F.count(F.lit(1)).alias("support"))


def loss(probes: DataFrame, how: str = "median", least: int = 1) -> DataFrame:
    """Loss per link from (u, v, observer, lost) probes: unanswered over sent per observer, then merged.

    Redundant observers are merged by median (or mean); `few` flags links with fewer than `least` probes.
    """
    per = probes.groupBy("u", "v", "observer").agg(F.avg(F.col("lost").cast("double")).alias("p"), F.count(F.lit(1)).alias("n"))
    merged = F.median("p") if how == "median" else F.avg("p")
    return per.groupBy("u", "v").agg(merged.alias("loss"), F.sum("n").alias("probes")).withColumn("few", F.col("probes") < least)


def latency_by_difference(hops: DataFrame, symmetric: DataFrame | None = None) -> DataFrame:
    """Half the RTT difference of adjacent hops, floored at 0, median over traces.

    symmetric: (u, v) links usable for it (seen in reverse on the reverse trace); None: all.
    """
    w = W.partitionBy("trace_id").orderBy("pos")
    pairs = hops.select(F.col("cluster").alias("u"), F.lead("cluster").over(w).alias("v"), F.col("rtt").alias("r0"), F.lead("rtt").over(w).alias("r1")).where("v is not null and u <> v")
    if symmetric is not None:
        pairs = pairs.join(symmetric.select("u", "v").distinct(), ["u", "v"], "left_semi")
    return pairs.groupBy("u", "v").agg(F.median(F.greatest((F.col("r1") - F.col("r0")) / 2, F.lit(0.0))).alias("latency_ms"), F.count(F.lit(1)).alias("n"))


def symmetric_traces(hops: DataFrame) -> DataFrame:
    """Hops of traces src->dst for which there is a trace dst->src over the same clusters."""
    sets = hops.groupBy("trace_id").agg(F.min_by("cluster", "pos").alias("s"), F.max_by("cluster", "pos").alias("d"), F.array_sort(F.collect_set("cluster")).alias("set"))
    back = sets.select(F.col("s").alias("d"), F.col("d").alias("s"), "set").distinct()
    return hops.join(sets.join(back, ["s", "d", "set"], "left_semi").select("trace_id"), "trace_id", "left_semi")


def symmetric_links(hops: DataFrame) -> DataFrame:
    """Links u->v on a trace src->dst whose reverse is on the trace dst->src with the same clusters."""
    pairs = steps(symmetric_traces(hops)).select("u", "v").distinct()
    return pairs.join(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")), ["u", "v"], "left_semi")


def peel(paths: DataFrame, known: DataFrame, most_rounds: int = 8) -> DataFrame:
    """Solve links that are the only unknown one on a path with a known total, round by round.

    paths: (trace_id, total_ms, u, v) rows, one for each link; known: (u, v, latency_ms). A link solved by
    several paths takes the median. Ends when a round solves nothing new.
    """
    known = written(known.select("u", "v", "latency_ms"))
    for _ in range(most_rounds):
        state = paths.join(known, ["u", "v"], "left").withColumn("open", F.col("latency_ms").isNull())
        one = state.groupBy("trace_id").agg(
            F.count_if("open").alias("n"), F.first("total_ms").alias("total"), F.sum(F.coalesce("latency_ms", F.lit(0.0))).alias("sum"),
            F.max(F.when(F.col("open"), F.struct("u", "v"))).alias("link"),
        ).where("n = 1")
        fresh = one.select("link.u", "link.v", F.greatest(F.col("total") - F.col("sum"), F.lit(0.0)).alias("ms")).groupBy("u", "v").agg(F.median("ms").alias("latency_ms"))
        fresh = written(fresh)
        if fresh.isEmpty():
            break
        known = known.unionByName(fresh)
    return known


def annotate(links: DataFrame, latency: DataFrame, loss_: DataFrame) -> DataFrame:
    """links with latency_ms and loss. Unmeasured loss is 0; unmeasured latency the median of its kind, flagged."""
    both = links.join(latency.select("u", "v", "latency_ms"), ["u", "v"], "left").join(loss_.select("u", "v", "loss"), ["u", "v"], "left")
    inside = both["as_u"].eqNullSafe(both["as_v"])
    usual = both.groupBy(inside.alias("inside")).agg(F.median("latency_ms").alias("usual"))
    met = both.withColumn("inside", inside).join(F.broadcast(usual), "inside", "left")
    return met.select("u", "v", "as_u", "as_v", "support", F.coalesce("latency_ms", "usual", F.lit(0.0)).alias("latency_ms"), F.col("latency_ms").isNull().alias("latency_guessed"), F.coalesce("loss", F.lit(0.0)).alias("loss"))


def supplier_atlas(hops: DataFrame) -> DataFrame:
    """The annotated links of a hop view whose rtt_step and loss belong to the link into the hop, in one pass."""
    pairs = steps(hops, "rtt_step", "loss")
    return pairs.groupBy("u", "v").agg(
        F.min("as_u").alias("as_u"), F.min("as_v").alias("as_v"), F.count(F.lit(1)).alias("support"),
        F.round(F.avg("rtt_step"), 6).alias("latency_ms"), F.round(F.avg("loss"), 6).alias("loss"),
    )


def frontier(observations: DataFrame, redundancy: int = 2, passes: int = 2) -> DataFrame:
    """Assign every link to `redundancy` of its observers, near ones first, spreading load.

    observations: (u, v, observer, distance). Observers of a link are ordered by (load bucket, distance,
    mixed id); the load of a pass is the share each observer got in the pass before.
    """
    mixed = F.pmod(F.col("observer") * 2654435761 + F.col("u") * 40503 + F.col("v") * 97, F.lit(4294967296))
    obs = observations.groupBy("u", "v", "observer").agg(F.min("distance").alias("distance")).withColumn("mix", mixed)
    load = None
    for i in range(passes):
        state = obs.withColumn("bucket", F.lit(0)) if load is None else obs.join(load, "observer", "left").withColumn("bucket", F.coalesce("bucket", F.lit(0)))
        w = W.partitionBy("u", "v").orderBy("bucket", "distance", "mix", "observer")
        got = state.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= redundancy).select("u", "v", "observer", "rank")
        if i < passes - 1:
            per = got.groupBy("observer").agg(F.count(F.lit(1)).alias("n"))
            load = per.select("observer", F.floor(F.log2("n")).cast("int").alias("bucket"))
    return got
