"""The search graph: nodes are (plane, layer, cluster), edges go the way traffic goes.

node = plane * 2^33 + layer * 2^32 + cluster; plane 0 holds the links towards destinations, plane 1 + source those that a
source saw itself; layer 1 is up, 0 is down (and the only one without layers).
edges: v, w, as_v, as_w, us (microseconds), kind (0 inside an AS or free, 1 late exit, 2 AS crossing), ecls (0, 1, 2).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeatlas.plans.policy import Policy
from routeatlas.sources.tables import small

PLANE, LAYER = 1 << 33, 1 << 32


def node_id(plane: Column, layer: Column | int, cluster: Column) -> Column:
    return plane.cast("long") * PLANE + (F.lit(layer) if isinstance(layer, int) else layer).cast("long") * LAYER + cluster.cast("long")


def cluster_of(node: Column) -> Column:
    return F.pmod(node, F.lit(LAYER))


def plane_of(owner: Column, policy: Policy) -> Column:
    """0 for links towards destinations, else the plane of the source that saw the link."""
    own = (owner + 1).cast("long") if policy.from_src_scope == "own" else F.lit(1).cast("long")
    return F.when(owner.isNull(), F.lit(0).cast("long")).otherwise(own)


def start_node(source: Column, policy: Policy, plane: Column) -> Column:
    return node_id(plane, 1 if policy.layered else 0, source)


def up_down(links: DataFrame, rel: DataFrame | None, policy: Policy, late: DataFrame | None = None) -> DataFrame:
    """Edges of the links (u, v, as_u, as_v, latency_ms, owner) under a policy.

    A link to a provider leads up to up, to a customer down to down, to a peer up to down; siblings and links inside an AS
    keep the layer; each cluster leads from up to down for free.
    """
    base = links.select("u", "v", "as_u", "as_v", F.round(F.col("latency_ms") * 1000).cast("long").alias("us"), plane_of(F.col("owner"), policy).alias("plane") if "owner" in links.columns else F.lit(0).cast("long").alias("plane"))
    if not policy.planes:
        base = base.withColumn("plane", F.lit(0).cast("long"))
    if not policy.directed:
        base = base.unionByName(base.select(F.col("v").alias("u"), F.col("u").alias("v"), F.col("as_v").alias("as_u"), F.col("as_u").alias("as_v"), "us", "plane"))
    base = base.groupBy("plane", "u", "v", "as_u", "as_v").agg(F.min("us").alias("us"))
    if policy.planes:
        both = base.where("plane > 0").select(F.lit(0).cast("long").alias("plane"), "u", "v", "as_u", "as_v", "us").limit(0)
        base = base.unionByName(both)
    inside = F.col("as_u") == F.col("as_v")
    if rel is not None:
        r = rel.select(F.col("a").alias("as_v"), F.col("b").alias("as_u"), "kind")
        base = base.join(small(r), ["as_u", "as_v"], "left")
    else:
        base = base.withColumn("kind", F.lit(None).cast("string"))
    if late is not None and policy.late_exit:
        l = late.select(F.col("a").alias("as_u"), F.col("b").alias("as_v"), F.lit(True).alias("late"))
        base = base.join(small(l.distinct()), ["as_u", "as_v"], "left")
    else:
        base = base.withColumn("late", F.lit(None).cast("boolean"))
    unknown = "peer" if policy.unknown == "peer" else None
    said = F.when(inside, "inside").otherwise(F.coalesce("kind", F.lit(unknown).cast("string")))
    ecls = F.when(said == "provider", 2).when(said == "peer", 1).otherwise(0)
    step = F.when(inside, 0).when(F.col("late"), 1).otherwise(2)
    base = base.withColumns({"said": said, "ecls": ecls if policy.prefer == "relationship" else F.lit(0), "step": step})

    def edge(la: int, lb: int) -> Column:
        return F.struct(node_id(F.col("plane"), la, F.col("u")).alias("v"), node_id(F.col("plane"), lb, F.col("v")).alias("w"))

    none = F.array().cast("array<struct<v: bigint, w: bigint>>")
    if policy.layered:
        same = F.array(edge(1, 1), edge(0, 0))
        sibling = same if policy.siblings == "both" else none
        made = F.when(F.col("said") == "inside", same).when(F.col("said") == "provider", F.array(edge(1, 1))).when(F.col("said") == "customer", F.array(edge(0, 0))).when(F.col("said") == "peer", F.array(edge(1, 0))).when(F.col("said") == "sibling", sibling).otherwise(none)
    else:
        made = F.array(edge(0, 0))
    edges = base.select(F.explode(made).alias("e"), "as_u", "as_v", "us", F.col("step").cast("int").alias("kind"), F.col("ecls").cast("int").alias("ecls")).select("e.v", "e.w", F.col("as_u").alias("as_v"), F.col("as_v").alias("as_w"), "us", "kind", "ecls")
    ends = base.select("plane", F.col("u").alias("c"), F.col("as_u").alias("x")).unionByName(base.select("plane", F.col("v").alias("c"), F.col("as_v").alias("x"))).distinct()
    free = lambda v, w, rows: rows.select(v.alias("v"), w.alias("w"), F.col("x").alias("as_v"), F.col("x").alias("as_w"), F.lit(0).cast("long").alias("us"), F.lit(0).alias("kind"), F.lit(0).alias("ecls"))
    if policy.layered:
        edges = edges.unionByName(free(node_id(F.col("plane"), 1, F.col("c")), node_id(F.col("plane"), 0, F.col("c")), ends))
    if policy.planes:
        own = ends.where("plane > 0").select("c", "x", "plane", F.explode(F.array(*[F.lit(i) for i in ((0, 1) if policy.layered else (0,))])).alias("layer"))
        edges = edges.unionByName(free(node_id(F.col("plane"), F.col("layer"), F.col("c")), node_id(F.lit(0), F.col("layer"), F.col("c")), own))
    return edges


def closure(edges: DataFrame, most_doublings: int = 6) -> DataFrame:
    """Least-latency ways over class-keeping edges inside ASes (kind 0): (v, w, us, path from v up to but without w).

    Min-plus doubling; ties by length, then path. ASes are small, so the closure is a small multiple of the edges.
    """
    from routeatlas.functions.lineage import written

    one = edges.where("kind = 0 and ecls = 0").select("v", "w", "us", F.array("v").alias("path"))
    have = written(one.groupBy("v", "w").agg(F.min(F.struct("us", F.size("path").alias("len"), "path")).alias("m")).select("v", "w", "m.us", "m.path"))
    for _ in range(most_doublings):
        a, b = have.alias("a"), have.alias("b")
        two = a.join(b, F.col("a.w") == F.col("b.v")).where("a.v <> b.w").select(F.col("a.v"), F.col("b.w"), (F.col("a.us") + F.col("b.us")).alias("us"), F.concat("a.path", "b.path").alias("path"))
        best = have.unionByName(two).groupBy("v", "w").agg(F.min(F.struct("us", F.size("path").alias("len"), "path")).alias("m")).select("v", "w", "m.us", "m.path")
        best = written(best)
        grown = best.agg(F.count(F.lit(1)), F.sum("us")).first() != have.agg(F.count(F.lit(1)), F.sum("us")).first()
        have = best
        if not grown:
            break
    return have
