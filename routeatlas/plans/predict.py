"""From an atlas to predicted routes: batch by destination, pick the start, both ways, latency and loss."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.models import composed_loss
from routeatlas.plans import broadcast, expand, relational
from routeatlas.plans.policy import Policy
from routeatlas.plans.relational import PolicyData
from routeatlas.sources.tables import small


@dataclass
class Atlas:
    """links: u, v, as_u, as_v, latency_ms, loss, owner (null: towards destinations). clusters: cluster, asn."""

    links: DataFrame
    clusters: DataFrame
    data: PolicyData = field(default_factory=PolicyData)


def labels(atlas: Atlas, dsts: DataFrame, policy: Policy, solver: str | None = None) -> DataFrame:
    """Solve every distinct destination once; all sources share the result. dsts: (dst[, prefix][, src]); with src only the sources' labels are made."""
    edges = expand.up_down(atlas.links, atlas.data.relationships, policy, atlas.data.late)
    from routeatlas.functions.lineage import written

    edges = written(edges)
    has = dsts if "prefix" in dsts.columns else dsts.withColumn("prefix", F.lit(None).cast("long"))
    keys = has.select("dst", "prefix").distinct()
    if "src" in has.columns:
        starts = [start_of(F.col("src"), policy, own).cast("long") for own in ([True, False] if policy.planes else [False])]
        keys = has.groupBy("dst", "prefix").agg(F.flatten(F.collect_set(F.array(*starts))).alias("asked"))
    asked = keys.join(atlas.clusters.select(F.col("cluster").alias("dst"), F.col("asn").alias("das")), "dst")
    how = solver or policy.solver
    if how == "auto":
        named = edges.sparkSession.conf.get("routeatlas.solver", "auto")
        how = named if named != "auto" else ("broadcast" if edges.limit(broadcast.MOST_EDGES + 1).count() <= broadcast.MOST_EDGES else "relational")
    return (broadcast if how == "broadcast" else relational).solve(edges, asked, policy, atlas.data)


def start_of(source: Column, policy: Policy, own: bool) -> Column:
    """The node where a source's search ends: in its own plane or in the common one."""
    return expand.start_node(source, policy, expand.plane_of(source, policy) if own else F.lit(0))


def pick_start(labels_: DataFrame, pairs: DataFrame, policy: Policy) -> DataFrame:
    """pairs (src, dst, ...) with the label at the source's own plane, else at the common one; unreached pairs keep nulls and a reason."""
    if "prefix" in pairs.columns:
        labels_, pairs = labels_.withColumn("__p", F.coalesce("prefix", F.lit(-1))), pairs.withColumn("__p", F.coalesce("prefix", F.lit(-1)).cast("long"))
    else:
        labels_, pairs = labels_.withColumn("__p", F.lit(0)), pairs.withColumn("__p", F.lit(0))
    at = ["dst", "__p", "node"]
    best = labels_.groupBy(*at).agg(F.min(F.struct("cls", "hops", "worse", "exit_us", "pending", "latency_us", "path", "as_path")).alias("l")) if policy.label_key == "node_next_as" else labels_.select(*at, F.struct("cls", "hops", "worse", "exit_us", "pending", "latency_us", "path", "as_path").alias("l"))
    common = pairs.withColumn("node", start_of(F.col("src"), policy, False))
    met = common.join(best.withColumnRenamed("l", "common"), at, "left").drop("node")
    if policy.planes:
        met = met.withColumn("node", start_of(F.col("src"), policy, True)).join(best.withColumnRenamed("l", "own"), at, "left").drop("node")
    else:
        met = met.withColumn("own", F.lit(None).cast(best.schema["l"].dataType))
    l = F.coalesce("own", "common")
    out = met.withColumn("l", l).withColumn("plane_used", F.when(F.col("own").isNotNull(), "FROM_SRC").when(F.col("common").isNotNull(), "TO_DST"))
    path = clusters_of(F.col("l.path"))
    return out.select(
        *[c for c in pairs.columns if c != "__p"], path.alias("path"), F.col("l.as_path").alias("as_path"), (F.col("l.latency_us") / 1000.0).alias("latency_ms"), (F.col("l.hops") + F.col("l.pending")).alias("as_hops"), "plane_used",
        F.when(F.col("l").isNull(), "unreached").alias("reason"),
    )


def clusters_of(path: Column) -> Column:
    """Cluster ids of a node path; the layer or plane change inside a cluster is no hop."""
    ids = F.transform(path, expand.cluster_of)
    kept = F.filter(F.transform(ids, lambda c, i: F.when((i == 0) | (F.get(ids, i - 1) != c), c)), lambda c: c.isNotNull())
    return F.when(path.isNotNull(), kept)


def route(atlas: Atlas, pairs: DataFrame, policy: Policy, solver: str | None = None) -> DataFrame:
    """One-way predictions of (src, dst[, prefix])."""
    return pick_start(labels(atlas, pairs, policy, solver), pairs, policy)


def loss_of(paths: DataFrame, links: DataFrame, key: list[str]) -> DataFrame:
    """key columns and the loss composed along `path`; unmeasured links count as loss-free."""
    p = links.groupBy("u", "v").agg(F.max("loss").alias("loss"))
    hop = paths.where("size(path) > 1").select(*key, F.explode(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path")), lambda a, b: F.struct(a.alias("u"), b.alias("v")))).alias("s"))
    met = hop.select(*key, "s.u", "s.v").join(small(p), ["u", "v"], "left")
    return met.groupBy(*key).agg(composed_loss(F.col("loss")).alias("loss"))


def latency_of(paths: DataFrame, links: DataFrame, key: list[str]) -> DataFrame:
    """key columns and the sum of link latencies along `path`."""
    p = links.groupBy("u", "v").agg(F.min("latency_ms").alias("ms"))
    hop = paths.where("size(path) > 1").select(*key, F.explode(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path")), lambda a, b: F.struct(a.alias("u"), b.alias("v")))).alias("s"))
    return hop.select(*key, "s.u", "s.v").join(small(p), ["u", "v"], "left").groupBy(*key).agg(F.sum(F.coalesce("ms", F.lit(0.0))).alias("latency_ms"))


def bottleneck_of(paths: DataFrame, links: DataFrame, key: list[str]) -> DataFrame:
    """key columns and the least capacity along `path`."""
    p = links.groupBy("u", "v").agg(F.max("capacity").alias("capacity"))
    hop = paths.where("size(path) > 1").select(*key, F.explode(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path")), lambda a, b: F.struct(a.alias("u"), b.alias("v")))).alias("s"))
    return hop.select(*key, "s.u", "s.v").join(small(p), ["u", "v"], "left").groupBy(*key).agg(F.min("capacity").alias("capacity"))


def both_ways(atlas: Atlas, pairs: DataFrame, policy: Policy, solver: str | None = None) -> DataFrame:
    """Forward and reverse predictions with round-trip latency and loss: src, dst, path, as_path, back_path, back_as_path, fwd_ms, back_ms, rtt_ms, loss (round trip), fwd_loss.

    Both directions are one batch: swapped pairs are added, each distinct destination is solved once.
    """
    from routeatlas.functions.lineage import written

    ends = pairs.select("src", "dst").distinct()
    every = ends.unionByName(ends.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    got = written(route(atlas, every, policy, solver))
    got = got.join(loss_of(got, atlas.links, ["src", "dst"]), ["src", "dst"], "left").withColumn("loss", F.when(F.col("path").isNotNull(), F.coalesce("loss", F.lit(0.0))))
    got = written(got)
    back = got.select(F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("path").alias("back_path"), F.col("as_path").alias("back_as_path"), F.col("latency_ms").alias("back_ms"), F.col("loss").alias("back_loss"))
    met = ends.join(got, ["src", "dst"]).join(back, ["src", "dst"], "left")
    return met.select(
        "src", "dst", "path", "as_path", "back_path", "back_as_path", F.col("latency_ms").alias("fwd_ms"), "back_ms", (F.col("latency_ms") + F.col("back_ms")).alias("rtt_ms"),
        (1 - (1 - F.col("loss")) * (1 - F.col("back_loss"))).alias("loss"), F.col("loss").alias("fwd_loss"), "as_hops", "plane_used", "reason",
    )


def with_fewer(policy: Policy, **changes) -> Policy:
    return replace(policy, **changes)


def asked_first(labels_: DataFrame, pairs: DataFrame) -> DataFrame:
    """Per destination, the level after which every asked source is settled: how early a search for few sources could stop."""
    at = pairs.select("src", "dst").join(labels_.select("dst", expand.cluster_of(F.col("node")).alias("src"), "hops"), ["src", "dst"])
    first = at.groupBy("src", "dst").agg(F.min("hops").alias("hops"))
    return first.groupBy("dst").agg(F.max("hops").alias("level"))


def next_pointer_walk(labels_: DataFrame, pairs: DataFrame, policy: Policy, most: int = 40) -> DataFrame:
    """Paths by following next nodes round by round, as an alternative to carried arrays: (src, dst, path)."""
    step = labels_.select("dst", F.col("node").alias("at"), F.get("path", F.lit(1)).alias("next"))
    walk = pairs.withColumn("at", expand.start_node(F.col("src"), policy, F.lit(0))).withColumn("path", F.array("at"))
    from routeatlas.functions.lineage import written

    done = None
    for _ in range(most):
        met = written(walk.join(step, ["dst", "at"]))
        ended = met.where("next is null").select("src", "dst", clusters_of(F.col("path")).alias("path"))
        done = ended if done is None else done.unionByName(ended)
        walk = met.where("next is not null").select("src", "dst", F.col("next").alias("at"), F.array_append("path", F.col("next")).alias("path"))
        if walk.isEmpty():
            break
    return done


def rank_in(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    """Rows of rank 1..k in each group."""
    return df.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)
