"""Queries of the route search, the baselines, the measures and the applications."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from routeatlas.apps import choose
from routeatlas.baselines import simple, splice
from routeatlas.experiments import context
from routeatlas.functions.lineage import written
from routeatlas.functions.models import call_score, in_millionths, long_transfer, short_transfer, throughput
from routeatlas.metrics import paths as M
from routeatlas.operators import asgraph, delta
from routeatlas.operators import links as L
from routeatlas.operators.prefix import mixed
from routeatlas.plans import broadcast, expand, predict, relational
from routeatlas.plans.policy import BASE, PLAIN, PRESETS
from routeatlas.plans.relational import PolicyData
from routeatlas.queries import world_sql as S
from routeatlas.queries.builders import _NEAR, _PREF, TRI, P, planted_relations
from routeatlas.queries.registry import query
from routeatlas.sources import planted
from routeatlas.sources.tables import table

_PREF_W3 = "WITH RECURSIVE " + _PREF[_PREF.index("p AS (SELECT trace_id") :].replace(_NEAR, S.DISTANCE)

# ---- route search -------------------------------------------------------------------------------


def _base(spark, d):
    late = spark.createDataFrame([p for a, b in planted.LATE_PAIRS for p in ((a, b), (b, a))], "a int, b int")
    rel = written(planted_relations(spark, d).select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"), "kind"))
    data = PolicyData(late=late, relationships=rel)
    dsts = planted.clusters(spark, d).select(F.col("cluster").alias("dst"), F.lit(None).cast("long").alias("prefix"), F.col("asn").alias("das"))
    return data, dsts, planted.links(spark, d)


def _labels(spark, d, policy, how=broadcast) -> DataFrame:
    data, dsts, ln = _base(spark, d)
    edges = written(expand.up_down(ln, data.relationships, policy, data.late))
    return how.solve(edges, dsts, policy, data)


@query("base_labels_w3", S.BASE)
def base_labels(spark, d):
    return _labels(spark, d, BASE).select("dst", "node", "cls", "hops", "exit_us", "pending", "latency_us", "next_as")


@query("base_labels_relational", S.BASE)
def base_labels_relational(spark, d):
    """The same labels by rounds of joins, for every destination."""
    return _labels(spark, d, BASE, relational).select("dst", "node", "cls", "hops", "exit_us", "pending", "latency_us", "next_as")


@query("late_exit_labels", S.LATE_LABELS)
def late_exit_labels(spark, d):
    """Labels that differ between late exit and early exit everywhere."""
    key = ["dst", "node", "hops", "exit_us", "pending"]
    late = _labels(spark, d, BASE).select(*key)
    return late.exceptAll(_labels(spark, d, predict.with_fewer(BASE, late_exit=False)).select(*key))


@query("phased_labels", S.PHASES)
def phased_labels(spark, d):
    """How many nodes each phase (customer, peer, provider routes) reaches for the first time."""
    return base_labels(spark, d).groupBy("cls", "hops").agg(F.count(F.lit(1)).alias("nodes"))


@query("plane_labels")
def plane_labels(spark, d):
    """Full-policy answers by the plane they come from."""
    return context(spark, d).predicted("full").groupBy("plane_used", "as_hops").agg(F.count(F.lit(1)).alias("pairs"))


@query("full_paths_w3")
def full_paths(spark, d):
    p = context(spark, d).predicted("full")
    return p.select("src", "dst", F.array_join(F.col("path").cast("array<string>"), "-").alias("path"), F.array_join(F.col("as_path").cast("array<string>"), "-").alias("as_path"), "latency_ms", "as_hops", "plane_used", "reason")


@query("next_as_labels")
def next_as_labels(spark, d):
    """Accuracy when a node keeps one label for each next AS, so no check is masked."""
    c = context(spark, d)
    pol = predict.with_fewer(PRESETS["full"], label_key="node_next_as")
    return M.accuracy(written(predict.route(c.atlas, c.validation, pol)), c.truth)


@query("round_trip")
def round_trip(spark, d):
    r = context(spark, d).round_trips("full")
    return r.select("src", "dst", F.round("rtt_ms", 6).alias("rtt_ms"), F.round("loss", 6).alias("loss"), "as_hops", "plane_used")


@query("pointer_walk", S.WALK)
def pointer_walk(spark, d):
    """Paths unrolled by following next nodes, which equal the carried ones."""
    lab = written(_labels(spark, d, PLAIN))
    pairs = context(spark, d).validation
    return predict.next_pointer_walk(lab, pairs, PLAIN).select("src", "dst", F.size("path").alias("clusters"))


_SP = f"WITH RECURSIVE {P[5:]}, sp(node, dst, ms) USING KEY (node, dst) AS (SELECT cluster, cluster, 0.0::DOUBLE FROM clusters UNION SELECT l.u, s.dst, min(s.ms + l.latency_ms) FROM sp s JOIN plinks l ON l.v = s.node LEFT JOIN recurring.sp o ON o.node = l.u AND o.dst = s.dst GROUP BY l.u, s.dst, o.ms HAVING o.ms IS NULL OR min(s.ms + l.latency_ms) < o.ms) SELECT node, dst, ms FROM sp"


@query("latency_shortest", _SP)
def latency_shortest(spark, d):
    ln = planted.links(spark, d)
    return simple.latency_shortest(ln, planted.clusters(spark, d).select(F.col("cluster").alias("dst")))


@query("early_stop_levels", S.EARLY_STOP)
def early_stop_levels(spark, d):
    lab = _labels(spark, d, BASE)
    return predict.asked_first(lab, context(spark, d).validation).groupBy("level").agg(F.count(F.lit(1)).alias("destinations"))


@query("late_exit_pairs", S.LATE_EXIT)
def late_exit_pairs(spark, d):
    """AS pairs inferred to choose crossings jointly, from the traces and measured latencies; these the atlas uses."""
    return context(spark, d).late_pairs()


# ---- accuracy -----------------------------------------------------------------------------------


@query("as_exact_by_preset")
def as_exact_by_preset(spark, d):
    """The ablation: one row per preset and per baseline."""
    c = context(spark, d)
    rows = None
    for name in PRESETS:
        one = M.accuracy(c.predicted(name), c.truth).withColumn("predictor", F.lit(name))
        rows = one if rows is None else rows.unionByName(one)
    for name, p in (("splice", _spliced(c)), ("splice_improved", _spliced(c, True))):
        rows = rows.unionByName(M.accuracy(p, c.truth).withColumn("predictor", F.lit(name)))
    return rows


def _spliced(c, improved: bool = False) -> DataFrame:
    """Splices of the validation pairs, forward."""

    def make() -> DataFrame:
        extra = (c.atlas.data.triples, c.atlas.data.preferences) if improved else ()
        return splice.predict(c.validation, c.out_hops(), c.in_hops(), *extra)

    return c.kept(f"splice {improved}", make)


def _spliced_both(c) -> DataFrame:
    """(src, dst, splice_ms, splice_loss): forward and reverse splices together; null where either is missing."""

    def make() -> DataFrame:
        back = splice.predict(c.validation.select(F.col("dst").alias("src"), F.col("src").alias("dst")), c.out_hops(), c.in_hops())
        sides = []
        for p, names in ((_spliced(c), ("src", "dst", "f")), (written(back), ("dst", "src", "b"))):
            loss = predict.loss_of(p, c.atlas.links, ["src", "dst"])
            sides.append(p.select("src", "dst", "latency_ms").join(loss, ["src", "dst"], "left").select(F.col("src").alias(names[0]), F.col("dst").alias(names[1]), F.col("latency_ms").alias(f"{names[2]}_ms"), F.coalesce("loss", F.lit(0.0)).alias(f"{names[2]}_loss")))
        met = c.validation.join(sides[0], ["src", "dst"], "left").join(sides[1], ["src", "dst"], "left")
        return met.select("src", "dst", (F.col("f_ms") + F.col("b_ms")).alias("splice_ms"), (1 - (1 - F.col("f_loss")) * (1 - F.col("b_loss"))).alias("splice_loss"), F.col("f_ms").alias("splice_fwd_ms"), F.col("b_ms").alias("splice_back_ms"))

    return c.kept("splice both", make)


@query("splice", S.SPLICE)
def splice_paths(spark, d):
    s = _spliced(context(spark, d))
    return s.select("src", "dst", F.array_join(F.col("as_path").cast("array<string>"), "-").alias("as_path"), "n_as", "latency_ms")


@query("splice_improved", S.improved(TRI, _PREF_W3))
def splice_improved(spark, d):
    s = _spliced(context(spark, d), True)
    return s.select("src", "dst", F.array_join(F.col("as_path").cast("array<string>"), "-").alias("as_path"), "n_as", "latency_ms")


@query("splice_loss", S.SPLICE_LOSS)
def splice_loss(spark, d):
    """Loss along the spliced paths from the measured links."""
    c = context(spark, d)
    return predict.loss_of(_spliced(c), c.atlas.links, ["src", "dst"]).withColumn("loss", in_millionths(F.col("loss")))


def _as_truth(c) -> DataFrame:
    a = c.clusters
    t = c.truth.join(a.select(F.col("cluster").alias("src"), F.col("asn").alias("sas")), "src").join(a.select(F.col("cluster").alias("dst"), F.col("asn").alias("das")), "dst")
    return t.where("sas <> das").groupBy("sas", "das").agg(F.min("as_path").alias("as_path"), F.min("path").alias("path"))


@query("as_valley_free")
def as_valley_free(spark, d):
    """The AS-level baseline: exact and length rates, and how often the truth is in its tied set."""
    c = context(spark, d)
    truth = written(_as_truth(c))
    rel = c.atlas.data.relationships
    got, dist = simple.as_valley_free(truth, rel)
    acc = M.accuracy(got, truth, ("sas", "das")).select("n", "exact", "same_length", "answered")
    inside = simple.in_tied_set(truth, rel, dist).agg(F.round(F.avg(F.coalesce("inside", F.lit(False)).cast("double")), 6).alias("in_tied_set"))
    return acc.crossJoin(inside)


@query("coverage_gap", S.COVERAGE)
def coverage_gap(spark, d):
    c = context(spark, d)
    return M.coverage_gap(c.truth, c.atlas.links)


def _rtt_estimates(c) -> DataFrame:
    """(src, dst, real_ms, full_ms, splice_ms, coord_ms, real_loss, full_loss, splice_loss) of the validation pairs, all of round trips."""

    def make() -> DataFrame:
        t = c.truth.select("src", "dst", (F.col("latency_ms") + F.col("back_ms")).alias("real_ms"), (1 - (1 - F.col("loss")) * (1 - F.col("back_loss"))).alias("real_loss"))
        full = c.round_trips("full").select("src", "dst", F.col("rtt_ms").alias("full_ms"), F.col("loss").alias("full_loss"))
        est = simple.coordinate_latency(c.validation, _coordinates(c)).select("src", "dst", F.col("est_ms").alias("coord_ms"))
        return t.join(full, ["src", "dst"], "left").join(_spliced_both(c), ["src", "dst"], "left").join(est, ["src", "dst"], "left")

    return c.kept("rtt", make)


def _coordinates(c) -> DataFrame:
    def make() -> DataFrame:
        ends = c.hops.groupBy("trace_id").agg(F.first("src").alias("i"), F.first("dst").alias("j"), F.max_by("rtt", "pos").alias("rtt"))
        return simple.coordinates(ends.select("i", "j", "rtt"), rounds=10)

    return c.kept("coords", make)


def _stacked(c, real: str, names: dict[str, str]) -> DataFrame:
    r = _rtt_estimates(c)
    return r.select("src", "dst", real, F.explode(F.array(*[F.struct(F.lit(n).alias("technique"), F.col(col).alias("estimate")) for n, col in names.items()])).alias("t")).select("src", "dst", real, "t.*")


@query("latency_error_cdf")
def latency_error_cdf(spark, d):
    s = _stacked(context(spark, d), "real_ms", {"full": "full_ms", "splice": "splice_ms", "coordinates": "coord_ms"})
    return M.error_quantiles(s, "estimate", "real_ms", ("technique",), 20.0)


@query("latency_error_cdf_fine")
def latency_error_cdf_fine(spark, d):
    """The whole distribution, a row for each ranked pair and technique."""
    s = _stacked(context(spark, d), "real_ms", {"full": "full_ms", "splice": "splice_ms", "coordinates": "coord_ms"}).where("estimate is not null")
    e = s.select("technique", "src", "dst", F.round(F.abs(F.col("estimate") - F.col("real_ms")), 6).alias("error"))
    return e.withColumn("share", F.round(F.cume_dist().over(W.partitionBy("technique").orderBy("error")), 6))


@query("loss_error_cdf")
def loss_error_cdf(spark, d):
    """Errors of round-trip loss: both predictors compose the same measured link losses along both directions."""
    s = _stacked(context(spark, d), "real_loss", {"full": "full_loss", "splice": "splice_loss"})
    return M.error_quantiles(s, "estimate", "real_loss", ("technique",), 0.1)


@query("closest10_overlap")
def closest10_overlap(spark, d):
    s = _stacked(context(spark, d), "real_ms", {"full": "full_ms", "splice": "splice_ms", "coordinates": "coord_ms"})
    out = None
    for t in ("full", "splice", "coordinates"):
        one = M.closest_overlap(s.where(F.col("technique") == t), "estimate", "real_ms").groupBy(F.lit(t).alias("technique")).agg(F.round(F.avg("overlap"), 6).alias("overlap"), F.count(F.lit(1)).alias("sources"))
        out = one if out is None else out.unionByName(one)
    return out


@query("embedding_closest10", "WITH e AS (SELECT vec_id, embedding FROM embeddings), q AS (SELECT * FROM e WHERE vec_id % 100 = 0), p AS (SELECT q.vec_id AS src, e.vec_id AS dst, round(list_distance(q.embedding::DOUBLE[], e.embedding::DOUBLE[]), 9) AS real, round(list_distance(q.embedding[1:8]::DOUBLE[], e.embedding[1:8]::DOUBLE[]), 9) AS est FROM q JOIN e ON q.vec_id <> e.vec_id), r AS (SELECT src, row_number() OVER (PARTITION BY src ORDER BY est, dst) <= 10 AS x, row_number() OVER (PARTITION BY src ORDER BY real, dst) <= 10 AS y FROM p) SELECT src, count(*) FILTER (WHERE x AND y) AS overlap FROM r GROUP BY src")
def embedding_closest10(spark, d):
    """Ten closest hosts by eight of their hidden coordinates against by all, for every hundredth host (the queries of a search) and all others."""
    e = table(spark, d, "embeddings", "vec_id", "embedding")
    q = e.where("vec_id % 100 = 0").select(F.col("vec_id").alias("src"), F.col("embedding").alias("x"))
    p = simple.against_all(e, q, "vec_id").where("src <> vec_id")
    head = lambda c: F.slice(c, 1, 8)
    p = p.select("src", F.col("vec_id").alias("dst"), F.round(simple.distance(F.col("x"), F.col("embedding")), 9).alias("real"), F.round(simple.distance(head("x"), head("embedding")), 9).alias("est"))
    return M.closest_overlap(p, "est", "real")


@query("coordinates_fit")
def coordinates_fit(spark, d):
    """Mean local error of the fitted coordinates in 2 and 5 dimensions."""
    c = context(spark, d)
    ends = c.hops.groupBy("trace_id").agg(F.first("src").alias("i"), F.first("dst").alias("j"), F.max("rtt").alias("rtt"))
    out = None
    for dim in (2, 5):
        st = _coordinates(c) if dim == 2 else simple.coordinates(ends.select("i", "j", "rtt"), dim=5, rounds=6, height=False)
        one = st.agg(F.count(F.lit(1)).alias("hosts"), F.round(F.avg("e"), 4).alias("error")).withColumn("dim", F.lit(dim))
        out = one if out is None else out.unionByName(one)
    return out


@query("path_stationarity", S.STATIONARY)
def path_stationarity(spark, d):
    """Shares of vantage pairs whose path of the next day is at least so similar."""
    c = context(spark, d)
    pairs = c.pairs.where("use = 'vantage'").select("src", "dst")
    two = planted.truth(spark, planted.world(spark, d, 2), pairs).select("src", "dst", "path")
    one = planted.truth(spark, c.world, pairs).select("src", "dst", "path")
    return M.shares(written(M.between_days(one, two)))


@query("planted_delta", S.DELTA)
def planted_delta(spark, d):
    """Delta of link loss between two days, both ways of counting a change."""
    a, b = (planted.links(spark, d, k).select("u", "v", "loss") for k in (1, 2))
    out = None
    for mode in ("value", "flip"):
        one = delta.diff(a, b, ["u", "v"], mode).groupBy("op").agg(F.count(F.lit(1)).alias("entries")).withColumn("mode", F.lit(mode))
        out = one if out is None else out.unionByName(one)
    return out


@query("forwarding_accuracy", S.FORWARD)
def forwarding_accuracy(spark, d):
    """The explicit forwarding table: entries, and how often walking it gives the true path."""
    c = context(spark, d)
    t = written(simple.forwarding_table(c.hops))
    got = simple.forward_walk(c.validation, t)
    same = c.truth.select("src", "dst", F.col("path").alias("true")).join(got, ["src", "dst"], "left")
    return same.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.coalesce((F.col("path") == F.col("true")).cast("double"), F.lit(0.0))), 6).alias("cluster_exact")).crossJoin(t.agg(F.count(F.lit(1)).alias("entries")))


# ---- applications -------------------------------------------------------------------------------


def _hosts(c, n: int, shift: int) -> DataFrame:
    """n clusters spread over the topology, as hosts."""
    w = W.orderBy(mixed(F.col("cluster"), shift), "cluster")
    return c.clusters.withColumn("r", F.row_number().over(w)).where(F.col("r") <= n).select(F.col("cluster").alias("host"), "r")


def _candidates(c) -> DataFrame:
    """(client, draw, replica) with predicted and true properties: 199 clients, 5 of 199 servers in each of 10 draws."""
    if "replicas" not in c._pred:
        clients, servers = _hosts(c, 199, 21), _hosts(c, 199, 22)
        n = servers.agg(F.max("r").alias("n"))
        draws = clients.crossJoin(F.broadcast(n)).select(F.col("host").alias("client"), "n", F.explode(F.sequence(F.lit(0), F.lit(9))).alias("draw"))
        draws = draws.select("client", "n", "draw", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("i"))
        spot = (mixed((F.col("client") * 80 + F.col("draw") * 8 + F.col("i")) % 2147483647, 23) % F.col("n") + 1).cast("int")
        five = draws.withColumn("r", spot).join(servers.select("r", F.col("host").alias("replica")), "r").where("replica <> client").dropDuplicates(["client", "draw", "replica"])
        five = written(predict.rank_in(five, ["client", "draw"], [F.col("i")], 5).select("client", "draw", "replica"))
        pairs = five.select(F.col("client").alias("src"), F.col("replica").alias("dst")).distinct()
        real = planted.truth(c.spark, c.world, pairs).select(F.col("src").alias("client"), F.col("dst").alias("replica"), (F.col("latency_ms") + F.col("back_ms")).alias("measured_ms"), (1 - (1 - F.col("loss")) * (1 - F.col("back_loss"))).alias("real_loss"))
        said = predict.both_ways(c.atlas, pairs, PRESETS["full"]).select(F.col("src").alias("client"), F.col("dst").alias("replica"), F.col("rtt_ms").alias("latency_ms"), "loss", "as_hops")
        est = simple.coordinate_latency(pairs, _coordinates(c)).select(F.col("src").alias("client"), F.col("dst").alias("replica"), "est_ms")
        c._pred["replicas"] = written(five.join(real, ["client", "replica"]).join(said, ["client", "replica"], "left").join(est, ["client", "replica"], "left"))
    return c._pred["replicas"]


def _download(c, by: tuple[str, ...], size: int, large: bool) -> DataFrame:
    cands = _candidates(c)
    time = long_transfer(F.col("measured_ms"), F.col("real_loss"), size) if large else short_transfer(F.col("measured_ms"), size)
    timed = cands.withColumn("seconds", time)
    best = timed.groupBy("client", "draw").agg(F.min("seconds").alias("optimum"))
    out = None
    for s in by:
        one = choose.replica(cands, s).join(timed.select("client", "draw", "replica", "seconds"), ["client", "draw", "replica"]).withColumn("strategy", F.lit(s))
        out = one if out is None else out.unionByName(one)
    out = out.unionByName(timed.groupBy("client", "draw").agg(F.min(F.struct("seconds", "replica")).alias("m")).select("client", "draw", F.col("m.replica").alias("replica"), F.col("m.seconds").alias("seconds"), F.lit("optimum").alias("strategy")))
    per = out.join(best, ["client", "draw"]).groupBy("strategy", "client").agg(F.median("seconds").alias("s"), F.median(F.col("seconds") / F.col("optimum")).alias("ratio"))
    return per.groupBy("strategy").agg(F.count(F.lit(1)).alias("clients"), F.round(F.avg("s"), 6).alias("mean_s"), F.round(F.median("s"), 6).alias("median_s"), F.round(F.avg("ratio"), 6).alias("over_optimum"))


@query("replica_small")
def replica_small(spark, d):
    """30 KB downloads by strategy against the optimum of five replicas."""
    return _download(context(spark, d), ("latency", "measured", "coordinates", "random", "as_hops"), 30_000, False)


@query("replica_large")
def replica_large(spark, d):
    """1.5 MB downloads by strategy."""
    return _download(context(spark, d), ("throughput", "latency", "measured", "coordinates", "random"), 1_500_000, True)


@query("replica_strategies")
def replica_strategies(spark, d):
    """How often each strategy picks the replica that measuring would."""
    cands = _candidates(context(spark, d))
    want = choose.replica(cands, "measured").withColumnRenamed("replica", "want")
    out = None
    for s in ("latency", "coordinates", "as_hops", "weighted", "random"):
        one = choose.replica(cands, s).join(want, ["client", "draw"]).groupBy(F.lit(s).alias("strategy")).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("replica") == F.col("want")).cast("double")), 6).alias("agrees"))
        out = one if out is None else out.unionByName(one)
    return out


@query("replica_prune")
def replica_prune(spark, d):
    """The two predicted best of each draw, for parallel transfer."""
    return choose.prune(_candidates(context(spark, d)), 2, ("client", "draw")).select("client", "draw", "replica", "rank")


def _relays(c) -> DataFrame:
    """Candidates of 1200 calls among 119 hosts, with predicted and real loss and latency."""
    if "relays" not in c._pred:
        hosts = written(_hosts(c, 119, 31))
        n = hosts.agg(F.max("r").alias("n"))
        ids = c.spark.range(1200).select(F.col("id").alias("call_id")).crossJoin(F.broadcast(n))
        a = (mixed(F.col("call_id"), 32) % F.col("n") + 1).cast("int")
        b = ((a - 1 + 1 + mixed(F.col("call_id"), 33) % (F.col("n") - 1)) % F.col("n") + 1).cast("int")
        calls = ids.select("call_id", a.alias("ra"), b.alias("rb"))
        calls = written(calls.join(hosts.select(F.col("r").alias("ra"), F.col("host").alias("src")), "ra").join(hosts.select(F.col("r").alias("rb"), F.col("host").alias("dst")), "rb").select("call_id", "src", "dst"))
        legs = hosts.select(F.col("host").alias("src")).crossJoin(F.broadcast(hosts.select(F.col("host").alias("dst")))).where("src <> dst")
        legs = written(legs)
        said = predict.both_ways(c.atlas, legs, PRESETS["full"]).select("src", "dst", F.col("fwd_ms").alias("latency_ms"), F.col("fwd_loss").alias("loss"))
        real = planted.truth(c.spark, c.world, legs).select("src", "dst", "latency_ms", "loss")
        p = choose.relay_candidates(calls, hosts, said)
        r = choose.relay_candidates(calls, hosts, real).select("call_id", "relay", F.col("loss").alias("real_loss"), F.col("latency_ms").alias("real_ms"), F.col("l1").alias("r1"), F.col("l2").alias("r2"))
        c._pred["relays"] = written(p.join(r, ["call_id", "relay"]))
    return c._pred["relays"]


@query("relay_two_stage")
def relay_two_stage(spark, d):
    return choose.relay_two_stage(_relays(context(spark, d)))


@query("relay_baselines")
def relay_baselines(spark, d):
    """Mean real loss, latency and call score of relayed calls by rule; near_src and near_dst use measured legs."""
    r = _relays(context(spark, d))
    seen = r.withColumn("l1", F.col("r1")).withColumn("l2", F.col("r2"))
    rules = {"two_stage": choose.relay_two_stage(r), "near_src": choose.relay_by(seen, "near_src"), "near_dst": choose.relay_by(seen, "near_dst"), "random": choose.relay_by(r, "random"), "optimum": choose.relay_by(r.withColumn("loss", F.col("real_loss")), "best")}
    out = None
    for name, got in rules.items():
        one = got.join(r.select("call_id", "relay", "real_loss", "real_ms"), ["call_id", "relay"]).groupBy(F.lit(name).alias("rule")).agg(
            F.count(F.lit(1)).alias("calls"), F.round(F.avg("real_loss"), 6).alias("loss"), F.round(F.percentile("real_loss", F.lit(0.9)), 6).alias("loss_q90"), F.round(F.avg("real_ms"), 6).alias("latency_ms"), F.round(F.avg(call_score(F.col("real_ms"), F.col("real_loss"))), 6).alias("score")
        )
        out = one if out is None else out.unionByName(one)
    return out


def _detours(c, n: int = 5) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(ranked, random, failure cases): 35 sources to every cluster by way of the other 34, outages of links by quarter-hour from the error events.

    Vias are ranked by predictions alone; random vias and the tries come from the true legs, so a case counts whether or not anything is predicted for it.
    """
    if "detours" not in c._pred:
        spark, d = c.spark, c.sf_dir
        srcs = c.pairs.where("use = 'validate'").select("src").distinct().orderBy("src").limit(35)
        srcs = written(srcs)
        via = srcs.withColumnRenamed("src", "via")
        # every leg, from a source to a via or from a via to a destination, is itself one of the pairs
        pairs = written(srcs.crossJoin(F.broadcast(c.clusters.select(F.col("cluster").alias("dst")))).where("src <> dst"))
        said = written(predict.route(c.atlas, pairs, PRESETS["full"]).select("src", "dst", "path", "as_path").where("path is not null"))
        real = written(planted.truth(spark, c.world, pairs).select("src", "dst", "path").where("path is not null"))

        def vias(t: DataFrame, *cols: str) -> DataFrame:
            one = t.select("src", F.col("dst").alias("via"), *[F.col(x).alias(f"{x}1") for x in cols]).join(F.broadcast(via), "via", "left_semi")
            two = t.select(F.col("src").alias("via"), "dst", *[F.col(x).alias(f"{x}2") for x in cols]).join(F.broadcast(via), "via", "left_semi")
            return pairs.join(one, "src").where("via <> dst and via <> src").join(two, ["via", "dst"]).select("src", "dst", "via", *[F.concat(f"{x}1", F.slice(f"{x}2", 2, 1000)).alias(x) for x in cols])

        said_vias = written(vias(said, "path", "as_path"))
        ranked = written(choose.detour_rank(said, said_vias, n))
        real_vias = written(vias(real))
        rand = written(choose.detour_random(real_vias, n))
        ln = planted.links(spark, d).where("u < v").select("u", "v", "as_u", "as_v")
        ln = ln.withColumn("r", F.row_number().over(W.orderBy("u", "v")) - 1)
        count = ln.agg(F.count(F.lit(1)).alias("n"))
        e = table(spark, d, "events", "event_id", "ts", "event_type").where("event_type = 'error'").select(F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 900_000_000).alias("round"), "event_id")
        down = e.crossJoin(F.broadcast(count)).select("round", (mixed(F.col("event_id"), 43) % F.col("n")).alias("r")).join(ln, "r").select("round", "u", "v").distinct()
        down = written(down.unionByName(down.select("round", F.col("v").alias("u"), F.col("u").alias("v"))))

        def broken(t: DataFrame, keys: list[str]) -> DataFrame:
            hop = t.select(*keys, F.explode(F.zip_with(F.slice("path", 1, F.greatest(F.size("path") - 1, F.lit(0))), F.slice("path", 2, F.greatest(F.size("path") - 1, F.lit(0))), lambda a, b: F.struct(a.alias("u"), b.alias("v")))).alias("s")).select(*keys, "s.u", "s.v")
            return hop.join(down, ["u", "v"]).select(*keys, "round").distinct()

        lost = written(broken(real, ["src", "dst"]))
        total = srcs.count()
        share = lost.groupBy("dst", "round").agg(F.count(F.lit(1)).alias("k")).where((F.col("k") >= 0.1 * total) & (F.col("k") <= 0.9 * total))
        cases = written(lost.join(share.select("dst", "round"), ["dst", "round"], "left_semi"))
        c._pred["detours"] = ranked
        c._pred["detours_random"], c._pred["detours_up"] = rand, written(choose.detour_tries(cases, real_vias, lost))
    return c._pred["detours"], c._pred["detours_random"], c._pred["detours_up"]


@query("detour_rank")
def detour_rank(spark, d):
    return _detours(context(spark, d))[0]


@query("detour_recovery")
def detour_recovery(spark, d):
    """Share of failure cases still unreachable after the first k detours: disjoint, random, and with every via watched."""
    ranked, rand, up = _detours(context(spark, d))
    out = choose.recover(ranked, up, 5).withColumn("strategy", F.lit("disjoint")).unionByName(choose.recover(rand, up, 5).withColumn("strategy", F.lit("random")))
    all_ = choose.monitored(up).select(F.lit(0).alias("k"), "cases", "unreachable", F.lit("monitored").alias("strategy"))
    return out.unionByName(all_)


@query("partial_failures", "WITH b AS (SELECT user_id % 10 AS dst, user_id AS src, CAST(floor(epoch(ts) / 86400) AS BIGINT) AS round, bool_or(event_type = 'error') AS down FROM events GROUP BY ALL) SELECT dst, round, round(avg(CASE WHEN down THEN 1.0 ELSE 0.0 END), 6) AS down FROM b GROUP BY dst, round HAVING round(avg(CASE WHEN down THEN 1.0 ELSE 0.0 END), 6) BETWEEN 0.1 AND 0.9")
def partial_failures(spark, d):
    e = table(spark, d, "events", "ts", "user_id", "event_type")
    day = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 86_400_000_000)
    return M.partial_failures(e.groupBy((F.col("user_id") % 10).alias("dst"), F.col("user_id").alias("src"), day.alias("round")).agg(F.bool_or(F.col("event_type") == "error").alias("down")))


_MOS = "least(4.5, greatest(1.0, CASE WHEN r < 0 THEN 1.0 WHEN r > 100 THEN 4.5 ELSE 1 + 0.035 * r + 7e-6::DOUBLE * r * (r - 60) * (100 - r) END))"


@query("mos", f"WITH x AS (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity * 6 AS ms, l_discount AS p FROM lineitem), y AS (SELECT *, 94.2 - 0.024 * ms - 0.11 * greatest(ms - 177.3, 0.0) - 11 - 40 * ln(1 + 10 * p) AS r FROM x) SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round({_MOS}, 6) AS score FROM y")
def mos(spark, d):
    x = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_discount")
    return x.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(call_score(F.col("l_quantity") * 6, F.col("l_discount")), 6).alias("score"))


@query("tcp_throughput", "WITH x AS (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity * 4 / 1000 AS r, l_discount AS p FROM lineitem), y AS (SELECT *, greatest(1.0, 4 * r) AS t0, 65536.0::DOUBLE / 1460 / r AS cap FROM x) SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(CASE WHEN p <= 0 THEN cap ELSE least(cap, 1 / (r * sqrt(4.0 * p / 3) + t0 * least(1.0, 3 * sqrt(6.0 * p / 8)) * p * (1 + 32 * p * p))) END * 1460, 3) AS bytes_s FROM y")
def tcp_throughput(spark, d):
    x = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_discount")
    return x.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(throughput(F.col("l_quantity") * 4, F.col("l_discount")), 3).alias("bytes_s"))


@query("measured_links", S.MEASURED)
def measured_links(spark, d):
    """Planted links the atlas measured, with the error of their latency: symmetric differencing, then the rest."""
    c = context(spark, d)
    est = L.latency_by_difference(c.hops, L.symmetric_links(c.hops)).withColumn("how", F.lit("symmetric")).unionByName(L.latency_by_difference(c.hops).withColumn("how", F.lit("all")))
    real = planted.links(spark, d).select("u", "v", F.col("latency_ms").alias("real_ms"))
    return M.error_quantiles(est.join(real, ["u", "v"]), "latency_ms", "real_ms", ("how",))


@query("peeled_links")
def peeled_links(spark, d):
    """Links whose latency is solved from paths with one unknown link: half the RTT of symmetric routes less their known links."""
    c = context(spark, d)
    h = L.symmetric_traces(c.hops)
    total = h.groupBy("trace_id").agg((F.max_by("rtt", "pos") / 2).alias("total_ms"))
    return L.peel(L.steps(h).select("trace_id", "u", "v").join(total, "trace_id"), L.latency_by_difference(c.hops, _often(c)), 4).select("u", "v", F.round("latency_ms", 6).alias("latency_ms"))


def _often(c) -> DataFrame:
    """Links that at least three symmetric traces cross: what peeling starts from."""
    st = L.steps(L.symmetric_traces(c.hops)).groupBy("u", "v").agg(F.count(F.lit(1)).alias("n"))
    return st.where("n >= 3").select("u", "v")


def rtt_steps(hops: DataFrame) -> DataFrame:
    """hops with rtt_step: half the RTT difference to the hop before, not below 0."""
    w = W.partitionBy("trace_id").orderBy("pos")
    return hops.withColumn("rtt_step", F.greatest((F.col("rtt") - F.lag("rtt").over(w)) / 2, F.lit(0.0)))


@query("outlier_links")
def outlier_links(spark, d):
    """Links that only one source saw, with RTT steps far from the usual ones between the same ASes."""
    from routeatlas.operators.traces import outliers

    c = context(spark, d)
    return outliers(rtt_steps(c.out_hops()), c.atlas.links.where("owner is null"), 8.0)


@query("udtf_paths")
def udtf_paths(spark, d):
    """The same answers through SQL: a LATERAL join with the table function predict_path."""
    from routeatlas.api import PathAtlas

    c = context(spark, d)
    PathAtlas(spark, c.atlas).register("w3")
    c.validation.repartition(8, "dst").sortWithinPartitions("dst").createOrReplaceTempView("ra_pairs")
    return spark.sql("SELECT p.src, p.dst, t.path, t.as_path, t.latency_ms, t.as_hops FROM ra_pairs p, LATERAL predict_path(p.src, p.dst) t")
