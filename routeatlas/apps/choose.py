"""What predictions are for: replicas, call relays and detours."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.functions.models import any_loss, throughput
from routeatlas.operators.prefix import mixed


def replica(cands: DataFrame, by: str = "latency", alpha: float = 0.5, seed: int = 3, keys: tuple[str, ...] = ("client", "draw")) -> DataFrame:
    """The chosen replica of each (client, draw): candidates carry latency_ms, loss, as_hops, est_ms, measured_ms as the strategy needs.

    latency: least predicted latency. throughput: best predicted large transfer. measured, coordinates: least measured_ms, est_ms.
    as_hops: fewest AS hops. weighted: alpha on hops, the rest on latency. random: seeded. Ties go to the smaller replica id.
    """
    cost: dict[str, Column] = {}
    if by == "throughput":
        c = -throughput(F.col("latency_ms"), F.col("loss"))
    elif by == "weighted":
        c = alpha * F.col("as_hops") * 10 + (1 - alpha) * F.col("latency_ms")
    elif by == "random":
        c = mixed(F.col("client") % 65536 * 32749 % 2147483647 + F.col("replica"), seed)
    else:
        c = F.col({"latency": "latency_ms", "measured": "measured_ms", "coordinates": "est_ms", "as_hops": "as_hops"}[by])
    cost["c"] = c
    best = cands.withColumn("c", c).groupBy(*keys).agg(F.min(F.struct(F.col("c").isNull().alias("none"), "c", "replica")).alias("m"))
    return best.select(*keys, F.col("m.replica").alias("replica"))


def prune(cands: DataFrame, k: int, keys: tuple[str, ...] = ("client",)) -> DataFrame:
    """The k candidates of least predicted latency, for parallel transfer; those without a prediction are left out."""
    return cands.where("latency_ms is not null").withColumn("rank", F.row_number().over(W.partitionBy(*keys).orderBy("latency_ms", "replica"))).where(F.col("rank") <= k)


def relay_candidates(calls: DataFrame, hosts: DataFrame, legs: DataFrame) -> DataFrame:
    """(call_id, src, dst, relay, loss, latency_ms): both legs of every relay but the ends. legs: (src, dst, latency_ms, loss).

    A leg without a route has null latency; then loss and latency_ms are null too. Hosts that may relay are few (a hundred or so), so the pairing is bounded by calls x hosts and joins on leg keys.
    """
    one = legs.select("src", F.col("dst").alias("relay"), F.col("latency_ms").alias("l1"), F.col("loss").alias("p1"))
    two = legs.select(F.col("src").alias("relay"), "dst", F.col("latency_ms").alias("l2"), F.col("loss").alias("p2"))
    may = F.broadcast(hosts.select(F.col("host").alias("relay")))
    met = calls.join(one.join(may, "relay"), "src").where("relay <> dst and relay <> src").join(two, ["relay", "dst"])
    return met.select("call_id", "src", "dst", "relay", F.when(F.col("l1").isNotNull() & F.col("l2").isNotNull(), any_loss(F.col("p1"), F.col("p2"))).alias("loss"), (F.col("l1") + F.col("l2")).alias("latency_ms"), "l1", "l2")


def relay_two_stage(cands: DataFrame, k: int = 10) -> DataFrame:
    """Of the k relays of least loss the one of least latency; fewer than k: of all. Relays without a prediction come after all others in both."""
    first = cands.withColumn("r", F.row_number().over(W.partitionBy("call_id").orderBy(F.col("loss").asc_nulls_last(), F.col("latency_ms").asc_nulls_last(), "relay"))).where(F.col("r") <= k)
    return first.groupBy("call_id").agg(F.min(F.struct(F.col("latency_ms").isNull().alias("none"), "latency_ms", "relay")).alias("m")).select("call_id", F.col("m.relay").alias("relay"))


def relay_by(cands: DataFrame, by: str, seed: int = 5) -> DataFrame:
    """Simple relay rules: near_src, near_dst, random, best (the least of loss). Nulls come last."""
    c = {"near_src": F.col("l1"), "near_dst": F.col("l2"), "random": mixed(F.col("call_id") % 65536 * 32749 % 2147483647 + F.col("relay"), seed), "best": F.col("loss")}[by]
    return cands.groupBy("call_id").agg(F.min(F.struct(c.isNull().alias("none"), c.alias("c"), "relay")).alias("m")).select("call_id", F.col("m.relay").alias("relay"))


def detour_rank(direct: DataFrame, vias: DataFrame, n: int, ends: bool = False) -> DataFrame:
    """(src, dst, k, via): the k-th via shares the fewest clusters, then ASes, with the direct path and the vias before it.

    direct: (src, dst, path, as_path); vias: (src, dst, via, path, as_path) of the two legs together. The ends and their
    ASes don't count unless asked. Greedy: n rounds, each a minimum per pair.
    """
    inner = lambda c: F.col(c) if ends else F.array_except(F.col(c), F.array(F.element_at(c, 1), F.element_at(c, -1)))
    used = direct.select("src", "dst", inner("path").alias("used"), inner("as_path").alias("used_as"))
    left = written(vias.where("via <> src and via <> dst").select("src", "dst", "via", inner("path").alias("p"), inner("as_path").alias("a")))
    out = None
    for k in range(1, n + 1):
        met = left.join(used, ["src", "dst"])
        cost = F.struct(F.size(F.array_intersect("p", "used")).alias("c"), F.size(F.array_intersect("a", "used_as")).alias("s"), "via", "p", "a")
        best = written(met.groupBy("src", "dst").agg(F.min(cost).alias("m"), F.first("used").alias("used"), F.first("used_as").alias("used_as")))
        one = best.select("src", "dst", F.lit(k).alias("k"), F.col("m.via").alias("via"))
        out = one if out is None else out.unionByName(one)
        used = best.select("src", "dst", F.array_union("used", "m.p").alias("used"), F.array_union("used_as", "m.a").alias("used_as"))
        left = left.join(best.select("src", "dst", F.col("m.via").alias("via")), ["src", "dst", "via"], "left_anti")
    return out


def detour_random(vias: DataFrame, n: int, seed: int = 9) -> DataFrame:
    """(src, dst, k, via): n seeded random vias."""
    key = (F.col("src") % 65536 * 32749 + F.col("dst") % 65536 * 131 + F.col("via")) % 2147483647
    w = W.partitionBy("src", "dst").orderBy(mixed(key, seed), "via")
    return vias.where("via <> src and via <> dst").withColumn("k", F.row_number().over(w)).where(F.col("k") <= n).select("src", "dst", "k", "via")


def detour_tries(cases: DataFrame, vias: DataFrame, lost: DataFrame) -> DataFrame:
    """(src, dst, round, via, works): every via of every failure case; a case without any keeps one row of null via that doesn't work.

    cases, lost: (src, dst, round) of the failures to get around and of all failures; vias: (src, dst, via).
    """
    one = lost.select("src", F.col("dst").alias("via"), "round", F.lit(True).alias("b1"))
    two = lost.select(F.col("src").alias("via"), "dst", "round", F.lit(True).alias("b2"))
    tries = cases.join(vias, ["src", "dst"], "left").join(one, ["src", "via", "round"], "left").join(two, ["via", "dst", "round"], "left")
    return tries.select("src", "dst", "round", "via", (F.col("via").isNotNull() & F.col("b1").isNull() & F.col("b2").isNull()).alias("works"))


def recover(ranks: DataFrame, up: DataFrame, n: int, total: DataFrame | None = None) -> DataFrame:
    """(k, cases, unreachable): share of failure cases that none of the first k vias gets around.

    ranks: (src, dst, k, via); up: (src, dst, round, via, works) of the failure cases.
    """
    tried = up.join(ranks, ["src", "dst", "via"])
    first = tried.where("works").groupBy("src", "dst", "round").agg(F.min("k").alias("first"))
    cases = up.select("src", "dst", "round").distinct().join(first, ["src", "dst", "round"], "left")
    ks = F.explode(F.sequence(F.lit(1), F.lit(n))).alias("k")
    return cases.select("first", ks).groupBy("k").agg(F.count(F.lit(1)).alias("cases"), F.round(F.avg((F.col("first").isNull() | (F.col("first") > F.col("k"))).cast("double")), 6).alias("unreachable"))


def monitored(up: DataFrame) -> DataFrame:
    """(cases, unreachable) if every via were watched all the time: an upper bound."""
    per = up.groupBy("src", "dst", "round").agg(F.bool_or("works").alias("any"))
    return per.agg(F.count(F.lit(1)).alias("cases"), F.round(F.avg((~F.col("any")).cast("double")), 6).alias("unreachable"))


def nearest_entry(vias: DataFrame) -> DataFrame:
    """(src, dst, via): the via of least latency from the source."""
    return vias.groupBy("src", "dst").agg(F.min(F.struct("l1", "via")).alias("m")).select("src", "dst", F.col("m.via").alias("via"))
