"""What traces and BGP say about ASes: degree, relationships, triples, preferences, providers, late exit.

AS paths come as long rows (trace_id, apos, asn) from `traces.as_hops`; feeds of BGP paths have the same form.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.sources.tables import small

def _by():
    return W.partitionBy("trace_id").orderBy("apos")


def adjacency(ap: DataFrame) -> DataFrame:
    """Distinct undirected AS adjacencies, both ways: (a, b)."""
    pairs = ap.select(F.col("asn").alias("a"), F.lead("asn").over(_by()).alias("b")).where("b is not null and a <> b").distinct()
    return pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()


def degrees(ap: DataFrame) -> DataFrame:
    return adjacency(ap).groupBy("a").agg(F.count(F.lit(1)).alias("degree")).withColumnRenamed("a", "asn")


def triples(ap: DataFrame, bgp: DataFrame | None = None, symmetric: bool = True) -> DataFrame:
    """Distinct runs of three ASes, closed under reversal if symmetric."""
    runs = lambda p: p.select(F.col("asn").alias("a1"), F.lead("asn", 1).over(_by()).alias("a2"), F.lead("asn", 2).over(_by()).alias("a3")).where("a3 is not null")
    found = runs(ap) if bgp is None else runs(ap).unionByName(runs(bgp))
    found = found.distinct()
    return found.unionByName(found.select(F.col("a3").alias("a1"), "a2", F.col("a1").alias("a3"))).distinct() if symmetric else found


def upstreams(ap: DataFrame) -> DataFrame:
    """(asn, upstream): ASes seen directly before an AS anywhere."""
    return ap.select("asn", F.lag("asn").over(_by()).alias("upstream")).where("upstream is not null").distinct()


def providers(ap: DataFrame, level: str = "as") -> DataFrame:
    """(asn[, prefix], provider): ASes seen directly before an AS on paths that end in it. level 'prefix': per destination prefix."""
    full = W.partitionBy("trace_id").orderBy("apos").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    keys = ["asn"] + (["prefix"] if level == "prefix" else [])
    ends = ap.select(*keys, F.lag("asn").over(_by()).alias("provider"), F.col("apos"), F.max("apos").over(full).alias("last"))
    return ends.where("apos = last and provider is not null").select(*keys, "provider").distinct()


def strict_providers(ap: DataFrame, level: str = "as") -> DataFrame:
    """Provider rows of the ASes (or prefixes) whose providers are a proper subset of their upstreams: the only ones a check needs."""
    prov = providers(ap, level)
    keys = [c for c in prov.columns if c != "provider"]
    up = upstreams(ap) if level == "as" else ap.select("asn", "prefix", F.lag("asn").over(_by()).alias("upstream")).where("upstream is not null").distinct()
    n_up = upstreams(ap).groupBy("asn").agg(F.count(F.lit(1)).alias("n_up")) if level == "prefix" else up.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_up"))
    n_prov = prov.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_prov"))
    fewer = n_prov.join(n_up, "asn" if level == "prefix" else keys).where("n_prov < n_up").select(*keys)
    return prov.join(fewer, keys, "left_semi")


def relationships(ap: DataFrame, peer_ratio: float = 60.0, sibling_votes: int = 1) -> DataFrame:
    """(a, b, kind) with kind provider, customer, peer or sibling as a is to b, both ways.

    The AS of highest degree on each path is its crest (the first if tied); edges before it vote that the left AS is
    the right one's customer, edges after it the reverse. Both directions voted more than `sibling_votes` times:
    siblings; else the majority. Edges at the crest, never used for transit elsewhere and with a degree ratio below
    `peer_ratio`: peers.
    """
    deg = degrees(ap)
    full = W.partitionBy("trace_id")
    rows = ap.select("trace_id", "apos", "asn").join(small(deg), "asn")
    rows = rows.withColumn("crest", F.max(F.struct("degree", (-F.col("apos")).alias("p"))).over(full))
    edges = rows.select(
        "trace_id", "apos", (-F.col("crest.p")).alias("top"), F.col("asn").alias("x"), F.col("degree").alias("dx"), F.lead("asn").over(_by()).alias("y"), F.lead("degree").over(_by()).alias("dy"),
    ).where("y is not null")
    up = F.col("apos") < F.col("top")
    voted = edges.select(
        F.when(up, F.col("x")).otherwise(F.col("y")).alias("cust"), F.when(up, F.col("y")).otherwise(F.col("x")).alias("prov"),
        F.when(up, F.col("apos") + 1 == F.col("top")).otherwise(F.col("apos") == F.col("top")).alias("at_crest"),
        F.when(up, F.col("dx")).otherwise(F.col("dy")).alias("dc"), F.when(up, F.col("dy")).otherwise(F.col("dx")).alias("dp"),
    )
    votes = voted.groupBy("cust", "prov").agg(F.count(F.lit(1)).alias("n"), F.bool_and("at_crest").alias("only_crest"), F.first("dc").alias("dc"), F.first("dp").alias("dp"))
    back = votes.select(F.col("cust").alias("prov"), F.col("prov").alias("cust"), F.col("n").alias("n_rev"), F.col("only_crest").alias("crest_rev"))
    both = votes.join(back, ["cust", "prov"], "left").withColumn("n_rev", F.coalesce("n_rev", F.lit(0)))
    ratio = F.greatest("dc", "dp") / F.least("dc", "dp")
    kind = (
        F.when(F.col("only_crest") & F.coalesce("crest_rev", F.lit(True)) & (ratio < peer_ratio), "peer")
        .when((F.col("n") > sibling_votes) & (F.col("n_rev") > sibling_votes), "sibling")
        .when((F.col("n") > F.col("n_rev")) | ((F.col("n") == F.col("n_rev")) & (F.col("dc") < F.col("dp"))) | ((F.col("n") == F.col("n_rev")) & (F.col("dc") == F.col("dp")) & (F.col("cust") < F.col("prov"))), "provider")
    )
    said = both.select(F.col("prov").alias("a"), F.col("cust").alias("b"), kind.alias("kind")).where("kind is not null")
    other = F.when(F.col("kind") == "provider", "customer").otherwise(F.col("kind"))
    return said.unionByName(said.select(F.col("b").alias("a"), F.col("a").alias("b"), other.alias("kind"))).distinct()


def merge_external(own: DataFrame, given: DataFrame) -> DataFrame:
    """Two relationship sources merged; what is given wins where both speak."""
    g = given.select("a", "b", F.col("kind").alias("given"))
    return own.join(g, ["a", "b"], "full_outer").select("a", "b", F.coalesce("given", "kind").alias("kind"))


def as_distance(adj: DataFrame, most: int = 12, targets: DataFrame | None = None) -> DataFrame:
    """(a, d, dist): hop distance of every connected AS to all others, or to the targets (d) only; one breadth-first level a round."""
    ends = adj.select(F.col("a").alias("d")).distinct()
    ends = ends if targets is None else ends.join(targets.select("d").distinct(), "d", "left_semi")
    dist = written(ends.select(F.col("d").alias("a"), "d", F.lit(0).alias("dist")))
    front = dist
    for k in range(1, most + 1):
        step = front.select(F.col("a").alias("b"), "d").join(adj, "b").select("a", "d").distinct()
        front = written(step.join(dist.select("a", "d"), ["a", "d"], "left_anti").select("a", "d", F.lit(k).alias("dist")))
        if front.isEmpty():
            break
        dist = dist.unionByName(front)
    return dist


def preferences(ap: DataFrame, ratio: float = 3.0, same_length: bool = True, distinct_routes: bool = False, adj: DataFrame | None = None, dist: DataFrame | None = None) -> DataFrame:
    """(a1, better, worse, n, n_rev): a1 chose `better` where `worse` led there as shortly, n times against n_rev.

    A route votes at each position against the neighbours it did not take: not among the ASes already passed, and (if
    same_length) as far from the destination as the rest of the route. A preference stays if it has at least
    `ratio` times the votes of its reverse; so at most one direction does, and none if votes waver.
    """
    adj = written(adjacency(ap)) if adj is None else adj
    full = W.partitionBy("trace_id").orderBy("apos").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    rows = ap.select("trace_id", "apos", "asn", F.lead("asn").over(_by()).alias("took"), F.max("apos").over(full).alias("last"), F.last("asn").over(full).alias("d"), F.collect_list("asn").over(_by().rowsBetween(W.unboundedPreceding, 0)).alias("passed"))
    taken = rows.where("took is not null").select(F.col("asn").alias("a1"), F.col("took").alias("better"), "d", (F.col("last") - F.col("apos") - 1).alias("left"), "passed", "trace_id")
    if distinct_routes:
        taken = taken.drop("trace_id").distinct()
    else:
        # many traces take the same decision: count equal ones before the graph is joined
        taken = taken.drop("trace_id")
    taken = taken.groupBy("a1", "better", "d", "left", "passed").agg(F.count(F.lit(1)).alias("m"))
    taken = written(taken)
    # distances only to the destinations that occur
    dist = as_distance(adj, targets=taken.select("d")) if dist is None else dist
    options = taken.join(adj.select(F.col("a").alias("a1"), F.col("b").alias("x")), "a1").where("x <> better and not array_contains(passed, x)")
    far = dist.select(F.col("a").alias("x"), "d", "dist")
    reach = options.join(far, ["x", "d"])
    if same_length:
        reach = reach.where(F.col("dist") == F.col("left"))
    votes = reach.groupBy("a1", "better", F.col("x").alias("worse")).agg(F.sum("m").alias("n"))
    back = votes.select("a1", F.col("worse").alias("better"), F.col("better").alias("worse"), F.col("n").alias("n_rev"))
    both = votes.join(back, ["a1", "better", "worse"], "left").withColumn("n_rev", F.coalesce("n_rev", F.lit(0)).cast("long"))
    return both.where(F.col("n") >= ratio * F.col("n_rev"))


def late_exit_pairs(crossings: DataFrame, inside: DataFrame, margin: int = 1, least: int = 2, clear_ms: float = 0.0) -> DataFrame:
    """(a, b): AS pairs that choose their crossing jointly rather than at the nearest exit.

    crossings: (as_a, as_b, u, egress, ingress, z, latency): observed crossing and final cluster z in b, with every
    other known crossing of the pair joined here. inside: (v, w, ms) distances within ASes. A crossing is informative
    if the early and the joint choice differ, each better than the other by more than clear_ms in its own measure; it votes for the one it equals.
    """
    seen = crossings.select("as_a", "as_b", "u", "egress", "ingress", "z").distinct()
    known = crossings.select("as_a", "as_b", F.col("egress").alias("e"), F.col("ingress").alias("i"), "latency").distinct()
    opts = seen.join(known, ["as_a", "as_b"])
    opts = opts.join(inside.select(F.col("v").alias("u"), F.col("w").alias("e"), F.col("ms").alias("d1")), ["u", "e"]).join(inside.select(F.col("v").alias("i"), F.col("w").alias("z"), F.col("ms").alias("d2")), ["i", "z"])
    key = ["as_a", "as_b", "u", "egress", "ingress", "z"]
    t = F.col("d1") + F.col("latency") + F.col("d2")
    best = opts.groupBy(*key).agg(F.min(F.struct("d1", "e", "i", t.alias("t"))).alias("early"), F.min(F.struct(t.alias("t"), "e", "i", "d1")).alias("joint"))
    told = best.where("early.e <> joint.e").where((F.col("joint.d1") - F.col("early.d1") >= clear_ms) & (F.col("early.t") - F.col("joint.t") >= clear_ms))
    votes = told.groupBy(F.col("as_a").alias("a"), F.col("as_b").alias("b")).agg(F.count_if(F.col("egress") == F.col("joint.e")).alias("late"), F.count_if(F.col("egress") == F.col("early.e")).alias("early"), F.count(F.lit(1)).alias("n"))
    return votes.where((F.col("n") >= least) & (F.col("late") >= F.col("early") + margin)).select("a", "b", "late", "early")
