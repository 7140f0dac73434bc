"""Other predictors to compare with: AS-level valley-free sampling, coordinates, forwarding tables, latency shortest paths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.operators.prefix import mixed
from routeatlas.plans.expand import LAYER
from routeatlas.sources.tables import small


def as_edges(rel: DataFrame) -> DataFrame:
    """(v, w) between (AS, layer) nodes: up to providers, down to customers, across to peers, free from up to down."""
    up, down = lambda c: F.col(c).cast("long") + LAYER, lambda c: F.col(c).cast("long")
    step = lambda f, t, k: rel.where(k).select(f("b").alias("v"), t("a").alias("w"), F.lit(1).alias("cost"))
    # rel says what a is to b: b goes to a
    edges = step(up, up, "kind = 'provider'").unionByName(step(down, down, "kind = 'customer'")).unionByName(step(up, down, "kind = 'peer'"))
    edges = edges.unionByName(step(up, up, "kind = 'sibling'")).unionByName(step(down, down, "kind = 'sibling'"))
    turn = rel.select("a").distinct().select(up("a").alias("v"), down("a").alias("w"), F.lit(0).alias("cost"))
    return edges.unionByName(turn).distinct()


def as_valley_free(pairs: DataFrame, rel: DataFrame, seed: int = 1, most: int = 14) -> tuple[DataFrame, DataFrame]:
    """(chosen, distances). pairs: (sas, das). Chosen: sas, das, as_path, one shortest valley-free path drawn at random.

    Distances (node, d, dist) come from level-synchronous search from every asked destination; a path is
    then drawn step by step among all tied continuations by seeded mixing.
    """
    edges = written(as_edges(rel))
    dist = written(pairs.select(F.col("das").cast("long").alias("d")).distinct().select(F.col("d").alias("node"), "d", F.lit(0).alias("dist")))
    front = dist
    for k in range(most):
        # free turns first: the up node of an AS is as near as its down node
        turn = front.join(edges.where("cost = 0"), front["node"] == edges["w"]).select(F.col("v").alias("node"), "d", F.lit(k).alias("dist"))
        turn = written(turn.join(dist.select("node", "d"), ["node", "d"], "left_anti").distinct())
        dist = dist.unionByName(turn)
        level = front.unionByName(turn)
        step = level.join(edges.where("cost = 1"), level["node"] == edges["w"]).select(F.col("v").alias("node"), "d").distinct()
        front = written(step.join(dist.select("node", "d"), ["node", "d"], "left_anti").select("node", "d", F.lit(k + 1).alias("dist")))
        if front.isEmpty():
            break
        dist = written(dist.unionByName(front))
    walk = pairs.select("sas", F.col("das").cast("long").alias("d")).distinct().withColumn("node", F.col("sas").cast("long") + LAYER).join(dist, ["node", "d"]).withColumn("p", F.array("node"))
    done = None
    for _ in range(2 * most):
        at_end = (F.col("node") % LAYER) == F.col("d")
        ended = walk.where(at_end & (F.col("dist") == 0)).select("sas", "d", "p")
        done = ended if done is None else done.unionByName(ended)
        walk = walk.where(~(at_end & (F.col("dist") == 0)))
        nxt = walk.join(edges, walk["node"] == edges["v"]).select("sas", "d", "p", "w", (F.col("dist") - F.col("cost")).alias("dist")).join(dist.select(F.col("node").alias("w"), "d", F.col("dist").alias("have")), ["w", "d"]).where("dist = have")
        draw = mixed((F.col("sas") * 7919 + F.col("d") * 104729 + F.col("w") % LAYER * 613 + F.floor(F.col("w") / LAYER)) % 2147483647, seed)
        walk = written(nxt.groupBy("sas", "d").agg(F.min(F.struct(draw.alias("x"), "w", "dist", "p")).alias("m")).select("sas", "d", F.col("m.w").alias("node"), "m.dist", F.array_append("m.p", F.col("m.w")).alias("p")))
        if walk.isEmpty():
            break
    ids = F.transform("p", lambda x: (x % LAYER).cast("int"))
    path = F.filter(F.transform(ids, lambda c, i: F.when((i == 0) | (F.get(ids, i - 1) != c), c)), lambda c: c.isNotNull())
    return done.select("sas", F.col("d").cast("int").alias("das"), path.alias("as_path")), dist


def in_tied_set(truth: DataFrame, rel: DataFrame, dist: DataFrame) -> DataFrame:
    """truth (sas, das, as_path) with `inside`: whether that path is one of the shortest valley-free ones.

    It must have the shortest length and never climb or cross after going down or across.
    """
    steps = truth.select("sas", "das", "as_path", F.size("as_path").alias("n"), F.posexplode(F.zip_with(F.slice("as_path", 1, F.size("as_path") - 1), F.slice("as_path", 2, F.size("as_path")), lambda x, y: F.struct(x.alias("b"), y.alias("a")))).alias("i", "s"))
    kinds = steps.join(small(rel.select(F.col("a").alias("ra"), F.col("b").alias("rb"), "kind")), (F.col("s.a") == F.col("ra")) & (F.col("s.b") == F.col("rb")), "left")
    w = W.partitionBy("sas", "das").orderBy("i")
    turned = F.coalesce(F.max(F.when(F.col("kind").isin("customer", "peer"), 1).otherwise(0)).over(w.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    ok = kinds.withColumn("bad", F.col("kind").isNull() | ((turned == 1) & F.col("kind").isin("provider", "peer")))
    told = ok.groupBy("sas", "das").agg(~F.bool_or("bad") & (F.first("n") > 0), F.first("n").alias("n")).toDF("sas", "das", "fine", "n")
    far = dist.where(F.col("node") >= LAYER).select((F.col("node") % LAYER).cast("int").alias("sas"), F.col("d").cast("int").alias("das"), "dist")
    return told.join(far, ["sas", "das"], "left").select("sas", "das", (F.col("fine") & (F.col("n") - 1 == F.col("dist"))).alias("inside"))


def coordinates(samples: DataFrame, dim: int = 2, rounds: int = 12, height: bool = True, gain: float = 0.25) -> DataFrame:
    """(host, x array, h, e): spring relaxation on RTT samples (i, j, rtt), all hosts moving at once by their mean force."""
    s = samples.select("i", "j", "rtt").unionByName(samples.select(F.col("j").alias("i"), F.col("i").alias("j"), "rtt")).where("rtt > 0 and i <> j")
    s = written(s)
    start = F.array(*[(mixed(F.col("host"), 11 + k) / 4294967296.0 - 0.5) * 100 for k in range(dim)])
    state = written(s.select(F.col("i").alias("host")).distinct().select("host", start.alias("x"), F.lit(0.1 if height else 0.0).alias("h"), F.lit(1.0).alias("e")))
    for _ in range(rounds):
        a = state.select(F.col("host").alias("i"), F.col("x").alias("xi"), F.col("h").alias("hi"), F.col("e").alias("ei"))
        b = state.select(F.col("host").alias("j"), F.col("x").alias("xj"), F.col("h").alias("hj"), F.col("e").alias("ej"))
        met = s.join(a, "i").join(b, "j")
        flat = F.sqrt(F.aggregate(F.zip_with("xi", "xj", lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda acc, v: acc + v))
        met = met.withColumn("flat", F.greatest(flat, F.lit(1e-6))).withColumn("d", F.col("flat") + F.col("hi") + F.col("hj")).withColumn("w", F.col("ei") / (F.col("ei") + F.col("ej")))
        pull = gain * F.col("w") * (F.col("rtt") - F.col("d"))
        moves = [F.avg(pull * (F.get("xi", F.lit(k)) - F.get("xj", F.lit(k))) / F.col("flat")).alias(f"m{k}") for k in range(dim)]
        err = F.abs(F.col("d") - F.col("rtt")) / F.col("rtt")
        step = met.groupBy("i").agg(*moves, F.avg(pull * F.col("hi") / F.col("d")).alias("mh"), F.avg(err * 0.25 * F.col("w") + F.col("ei") * (1 - 0.25 * F.col("w"))).alias("ne"))
        moved = state.join(step, state["host"] == step["i"])
        state = written(moved.select("host", F.array(*[F.get("x", F.lit(k)) + F.col(f"m{k}") for k in range(dim)]).alias("x"), (F.greatest(F.col("h") + F.col("mh"), F.lit(0.0)) if height else F.col("h")).alias("h"), F.col("ne").alias("e")))
    return state


def against_all(rows: DataFrame, queries: DataFrame, key: str, per_block: int = 10_000, shares: int = 64) -> DataFrame:
    """Every row beside every query, block by block: an equi-join on (block of queries, share of rows), so neither side need fit anywhere.

    key: the rows' id, which deals them to shares; queries are dealt to blocks of about per_block.
    """
    blocks = max(1, -(-queries.count() // per_block))
    q = queries.withColumns({"__b": F.pmod(F.xxhash64(*queries.columns[:1]), F.lit(blocks)), "__s": F.explode(F.sequence(F.lit(0), F.lit(shares - 1)))})
    r = rows.withColumns({"__b": F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))), "__s": F.pmod(F.xxhash64(key), F.lit(shares)).cast("int")})
    return r.join(q, ["__b", "__s"]).drop("__b", "__s")


def distance(x: Column, y: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(x, y, lambda p, q: (p - q).cast("double") * (p - q).cast("double")), F.lit(0.0), lambda acc, v: acc + v))


def coordinate_latency(pairs: DataFrame, state: DataFrame, via_prefix: DataFrame | None = None) -> DataFrame:
    """pairs (src, dst) with est_ms; via_prefix (host, representative) lets hosts without coordinates use their prefix's."""
    ends = pairs
    a, b = F.col("src"), F.col("dst")
    if via_prefix is not None:
        v = via_prefix
        ends = ends.join(v.select(F.col("host").alias("src"), F.col("representative").alias("rs")), "src", "left").join(v.select(F.col("host").alias("dst"), F.col("representative").alias("rd")), "dst", "left")
        a, b = F.coalesce("rs", "src"), F.coalesce("rd", "dst")
    ends = ends.withColumns({"a": a, "b": b})
    met = ends.join(state.select(F.col("host").alias("a"), F.col("x").alias("xa"), F.col("h").alias("ha")), "a").join(state.select(F.col("host").alias("b"), F.col("x").alias("xb"), F.col("h").alias("hb")), "b")
    return met.select(*pairs.columns, (distance(F.col("xa"), F.col("xb")) + F.col("ha") + F.col("hb")).alias("est_ms"))


def forwarding_table(hops: DataFrame) -> DataFrame:
    """(cluster, dst, next, n): the next cluster most traces took from a cluster towards a destination; ties to the smaller id."""
    w = W.partitionBy("trace_id").orderBy("pos")
    steps = hops.select("cluster", "dst", F.lead("cluster").over(w).alias("next")).where("next is not null and next <> cluster")
    n = steps.groupBy("cluster", "dst", "next").agg(F.count(F.lit(1)).alias("n"))
    return n.groupBy("cluster", "dst").agg(F.max_by(F.struct("next", "n"), F.struct(F.col("n"), -F.col("next"))).alias("m")).select("cluster", "dst", "m.next", "m.n")


def forward_walk(pairs: DataFrame, table: DataFrame, most: int = 20) -> DataFrame:
    """(src, dst, path) by following the table; pairs that get stuck or go round are left out."""
    walk, done = pairs.select("src", "dst", F.col("src").alias("cluster"), F.array("src").alias("path")), None
    for _ in range(most):
        met = written(walk.join(table.select("cluster", "dst", "next"), ["cluster", "dst"]).where("not array_contains(path, next)").select("src", "dst", F.col("next").alias("cluster"), F.array_append("path", F.col("next")).alias("path")))
        end = met.where("cluster = dst").select("src", "dst", "path")
        done = end if done is None else done.unionByName(end)
        walk = met.where("cluster <> dst")
        if walk.isEmpty():
            break
    return done


def latency_shortest(links: DataFrame, dsts: DataFrame, most: int = 30) -> DataFrame:
    """(node, dst, ms): least summed latency from every cluster to each destination, no policy: relaxed until nothing improves."""
    e = written(links.groupBy("u", "v").agg(F.min("latency_ms").alias("ms")))
    best = written(dsts.select(F.col("dst").alias("node"), "dst", F.lit(0.0).alias("ms")))
    front = best
    for _ in range(most):
        step = front.withColumnRenamed("ms", "far").join(e, front["node"] == e["v"]).select(F.col("u").alias("node"), "dst", F.round(F.col("far") + F.col("ms"), 6).alias("ms"))
        new = step.groupBy("node", "dst").agg(F.min("ms").alias("new"))
        front = written(new.join(best, ["node", "dst"], "left").where("ms is null or new < ms").select("node", "dst", F.col("new").alias("ms")))
        if front.isEmpty():
            break
        best = written(best.unionByName(front).groupBy("node", "dst").agg(F.min("ms").alias("ms")))
    return best
