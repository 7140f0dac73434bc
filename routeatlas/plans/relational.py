"""The route search as joins: one round of DataFrame operations for each (class, AS hops) level.

AS hops come before exit latency in the cost, so all labels of a level depend on lower levels and on distances inside ASes
only. A level is: take the candidates of the lowest level, drop settled nodes, rank by stored
preferences, spread inside the AS through the closure, keep the least cost for each (destination,
node), cross AS borders. Labels stay partitioned by destination; the graph is broadcast when small.

Cost order within a level: (worse, exit_us, pending, latency_us, nodes on the path, path), a total order, so every solver agrees.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeatlas.functions.lineage import cut, written
from routeatlas.plans.expand import PLANE, closure
from routeatlas.plans.policy import Policy
from routeatlas.sources.tables import small


@dataclass
class PolicyData:
    """Tables behind the checks; any may be None where the policy doesn't use it."""

    triples: DataFrame | None = None
    degrees: DataFrame | None = None
    preferences: DataFrame | None = None
    providers: DataFrame | None = None  # asn, [prefix], provider: only of ASes (prefixes) that the check is active for
    late: DataFrame | None = None
    relationships: DataFrame | None = None


KEEP = ["dst", "prefix", "das", "node", "asn", "cls", "hops", "worse", "exit_us", "pending", "latency_us", "next_as", "as_path", "path"]


def _key() -> Column:
    return F.struct("worse", "exit_us", "pending", "latency_us", F.size("path").alias("len"), "path", "next_as", "as_path", "asn", "cls", "hops", "prefix", "das")


def _best(rows: DataFrame, keys: list[str]) -> DataFrame:
    """The least label for each key; sorted aggregation on a struct."""
    got = rows.groupBy(*keys).agg(F.min(_key()).alias("m"))
    return got.select("dst", "node", "m.*").select(*KEEP)


def _checked(cand: DataFrame, policy: Policy, data: PolicyData) -> DataFrame:
    """Candidates (with as_w, the AS they entered, and beyond, the one after it) that pass every active check."""
    if policy.forbid_as_repeat:
        cand = cand.where(~F.array_contains(F.slice("as_path", 2, 1000), F.col("asn")))
    if policy.export == "triples" and data.triples is not None:
        t = data.triples.select(F.col("a1").alias("asn"), F.col("a2").alias("as_w"), F.col("a3").alias("beyond"), F.lit(True).alias("known"))
        cand = cand.join(small(t), ["asn", "as_w", "beyond"], "left")
        if data.degrees is not None:
            d = data.degrees.select(F.col("asn").alias("as_w"), "degree")
            cand = cand.join(small(d), "as_w", "left")
        else:
            cand = cand.withColumn("degree", F.lit(1 << 30))
        cand = cand.where(F.col("beyond").isNull() | F.col("known") | (F.coalesce("degree", F.lit(0)) <= policy.triple_min_degree)).drop("known", "degree")
    if policy.providers != "none" and data.providers is not None:
        has_prefix = "prefix" in data.providers.columns
        own = data.providers.where("prefix is not null") if has_prefix else None
        wide = data.providers.where("prefix is null") if has_prefix else data.providers
        last = F.col("beyond").isNull() & (F.col("as_w") == F.col("das"))
        checks = []
        if policy.providers == "prefix" and own is not None:
            checks.append((own, ["das", "prefix"], "p"))
        checks.append((wide, ["das"], "a"))
        ok, said = F.lit(True), F.lit(False)
        for rows, keys, tag in checks:
            named = rows.withColumnRenamed("asn", "das")
            active = named.select(*keys).distinct().withColumn(f"{tag}_active", F.lit(True))
            allowed = named.select(*keys, F.col("provider").alias("asn")).distinct().withColumn(f"{tag}_ok", F.lit(True))
            cand = cand.join(small(active), keys, "left").join(small(allowed), [*keys, "asn"], "left")
            here = F.coalesce(f"{tag}_active", F.lit(False)) & ~said
            ok = ok & (~here | F.coalesce(f"{tag}_ok", F.lit(False)))
            said = said | F.coalesce(f"{tag}_active", F.lit(False))
        cand = cand.where(~last | ok).drop("p_active", "p_ok", "a_active", "a_ok")
    return cand


def _relaxed(labels: DataFrame, edges: DataFrame, policy: Policy, data: PolicyData) -> DataFrame:
    """Candidates over border edges (kinds 1 and 2) from labels at w."""
    e = edges.where("kind > 0").select(F.col("v").alias("from"), F.col("w").alias("node"), F.col("as_v").alias("from_as"), F.col("as_w"), "us", "kind", "ecls")
    met = labels.join(small(e), "node")
    late = F.col("kind") == 1
    cand = met.select(
        "dst", "prefix", "das", F.col("from").alias("node"), F.col("from_as").alias("asn"), F.greatest("cls", "ecls").alias("cls"),
        F.when(late, F.col("hops")).otherwise(F.col("hops") + F.col("pending") + 1).alias("hops"), F.lit(0).alias("worse"),
        F.when(late, F.col("exit_us") + F.col("us") * (1 if policy.exit == "early" else 0)).otherwise(F.lit(0).cast("long")).alias("exit_us"), F.when(late, F.col("pending") + 1).otherwise(0).alias("pending"),
        (F.col("latency_us") + F.col("us")).alias("latency_us"), F.col("as_w").alias("next_as"), F.concat(F.array("from_as"), "as_path").alias("as_path"), F.concat(F.array("from"), "path").alias("path"),
        "as_w", F.col("next_as").alias("beyond"), "kind",
    )
    return _checked(cand, policy, data).select(*KEEP, "kind").where(F.col("hops") <= policy.max_hops)


def _preferred(seeds: DataFrame, data: PolicyData) -> DataFrame:
    """worse = losses - wins of the next AS among the candidates of the same (destination, plane, AS)."""
    group = ["dst", "pfx", "plane", "asn"]
    named = seeds.withColumn("plane", F.floor(F.col("node") / PLANE)).withColumn("pfx", F.coalesce("prefix", F.lit(-1)))
    opts = named.where("next_as is not null").select(*group, "next_as").distinct()
    p = small(data.preferences.select(F.col("a1").alias("asn"), F.col("better").alias("next_as"), F.col("worse").alias("other")))
    pairs = opts.join(p, ["asn", "next_as"]).join(opts.withColumnRenamed("next_as", "other"), [*group, "other"])
    one = pairs.select(*group, F.explode(F.array(F.struct("next_as", F.lit(-1).alias("s")), F.struct(F.col("other").alias("next_as"), F.lit(1).alias("s")))).alias("x"))
    score = one.select(*group, "x.next_as", "x.s").groupBy(*group, "next_as").agg(F.sum("s").cast("int").alias("score"))
    met = named.join(score, [*group, "next_as"], "left")
    return met.withColumn("worse", F.coalesce("score", F.lit(0))).select(*KEEP)


def solve(edges: DataFrame, dsts: DataFrame, policy: Policy, data: PolicyData, parts: int | None = None) -> DataFrame:
    """Labels of every node that reaches a destination: KEEP columns. dsts: (dst, prefix, das[, asked]), dst a cluster.

    With asked (an array of nodes) only these come back, and of the sources' planes only theirs are entered: nothing leads out of one.
    Driver work per level: the next level's number and whether anything is left.
    """
    spark = edges.sparkSession
    n = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    near = small(closure(edges).select(F.col("v").alias("from"), F.col("w").alias("node"), "us", F.col("path").alias("way")))
    keys = ["dst", "prefix", "node"] + (["next_as"] if policy.label_key == "node_next_as" else [])
    seeds = dsts.select(
        F.col("dst").cast("long").alias("dst"), F.col("prefix").cast("long").alias("prefix"), F.col("das").cast("int").alias("das"), F.col("dst").cast("long").alias("node"), F.col("das").cast("int").alias("asn"), F.lit(0).alias("cls"), F.lit(0).alias("hops"), F.lit(0).alias("worse"),
        F.lit(0).cast("long").alias("exit_us"), F.lit(0).alias("pending"), F.lit(0).cast("long").alias("latency_us"), F.lit(None).cast("int").alias("next_as"), F.array(F.col("das").cast("int")).alias("as_path"), F.array(F.col("dst").cast("long")).alias("path"),
    )
    entered = wanted = None
    if "asked" in dsts.columns:
        wanted = written(dsts.select(F.col("dst").cast("long").alias("dst"), F.explode("asked").alias("node")).distinct())
        entered = wanted.select("dst", F.floor(F.col("node") / PLANE).alias("plane")).where("plane > 0").distinct()
    early = F.lit(1 if policy.exit == "early" else 0)
    pool = cut(seeds.repartition(n, "dst"))
    settled: DataFrame | None = None
    has_late = data.late is not None and policy.late_exit and not edges.where("kind = 1").isEmpty()

    def allowed(rows: DataFrame) -> DataFrame:
        if entered is None:
            return rows
        plane = F.floor(F.col("node") / PLANE)
        return rows.where(plane == 0).unionByName(rows.withColumn("plane", plane).where("plane > 0").join(small(entered), ["dst", "plane"], "left_semi").drop("plane"))

    def same_keys(a: DataFrame, b: DataFrame) -> Column:
        on = F.lit(True)
        for k in keys:
            on = on & a[k].eqNullSafe(b[f"s_{k}"])
        return on

    while True:
        low = pool.agg(F.min(F.struct("cls", "hops")).alias("b")).first()["b"]
        if low is None:
            break
        here = pool.where((F.col("cls") == low["cls"]) & (F.col("hops") == low["hops"]))
        pool = pool.where((F.col("cls") != low["cls"]) | (F.col("hops") != low["hops"]))
        if policy.prefer == "observed" and data.preferences is not None:
            here = _preferred(here, data)
        raised: list[DataFrame] = []
        front, level = here, None
        while True:
            met = front.withColumnRenamed("node", "at").join(near.withColumnRenamed("node", "at"), "at")
            far = met.select(
                "dst", "prefix", "das", F.col("from").alias("node"), "asn", "cls", "hops", "worse", (F.col("exit_us") + F.col("us") * early).alias("exit_us"), "pending", (F.col("latency_us") + F.col("us")).alias("latency_us"),
                "next_as", "as_path", F.concat("way", "path").alias("path"),
            )
            rows = front.select(*KEEP).unionByName(allowed(far.select(*KEEP)))
            if level is not None:
                rows = rows.unionByName(level)
            if settled is not None:
                s = settled.select(*[F.col(k).alias(f"s_{k}") for k in keys])
                rows = rows.join(s, same_keys(rows, s), "left_anti")
            fresh = cut(_best(rows, keys))
            if not has_late:
                level = fresh
                break
            over = _relaxed(fresh, edges.where("kind = 1"), policy, data).drop("kind")
            raised.append(over.where(F.col("cls") > low["cls"]))
            over = over.where(F.col("cls") == low["cls"])
            # a late crossing that improves nothing ends the level
            b = fresh.select(*[F.col(k).alias(f"s_{k}") for k in keys], F.struct("worse", "exit_us", "pending", "latency_us", F.size("path").alias("len"), "path").alias("have"))
            better = over.join(b, same_keys(over, b), "left").where(F.col("have").isNull() | (F.struct("worse", "exit_us", "pending", "latency_us", F.size("path").alias("len"), "path") < F.col("have"))).select(*KEEP)
            if settled is not None:
                s = settled.select(*[F.col(k).alias(f"s_{k}") for k in keys])
                better = better.join(s, same_keys(better, s), "left_anti")
            better = cut(better)
            level = fresh
            if better.isEmpty():
                break
            front = better
        crossing = _relaxed(level, edges.where("kind = 2"), policy, data).drop("kind")
        for r in raised:
            crossing = crossing.unionByName(r)
        if policy.prefer == "relationship":
            # free edges that raise the class don't exist; crossings of a late peer were collected above
            crossing = crossing.where((F.col("cls") > low["cls"]) | (F.col("hops") > low["hops"]))
        settled = cut(level if settled is None else settled.unionByName(level))
        pool = pool.unionByName(crossing)
        s = settled.select(*[F.col(k).alias(f"s_{k}") for k in keys])
        pool = pool.join(s, same_keys(pool, s), "left_anti")
        # one candidate for each way on is enough
        pool = cut(pool.groupBy("dst", "node", "prefix", "next_as", "cls", "hops").agg(F.min(_key()).alias("m")).select("dst", "node", "m.*").select(*KEEP).repartition(n, "dst"))
    if settled is None:
        return seeds.limit(0)
    return settled if wanted is None else settled.join(wanted, ["dst", "node"], "left_semi").select(*KEEP)
