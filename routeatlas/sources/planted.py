"""A planted Internet with known routes, derived by arithmetic from the part table.

The topology (ASes, clusters, adjacencies, links, loss) is plain DataFrame work. Its routes obey
a hidden policy with per-AS exceptions that no predictor sees: they are the truth that predictions are
measured against. Sizes are bounded by construction: at most six clusters for each (brand, type), so the
route generator may hold the whole topology in every worker.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.operators.prefix import mixed
from routeatlas.sources.tables import table
from routeatlas.sources.views import part_asns

#: AS pairs that choose their crossing jointly.
LATE_PAIRS = ((0, 1), (2, 3))
HELD_OUT, TARGETS, SEED = 37, 100, 7


def clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(cluster, asn, rank, loc): the first 6, 4 or 2 parts of each AS by tier."""
    parts = part_asns(spark, sf_dir)
    ranked = parts.withColumn("rank", F.row_number().over(W.partitionBy("asn").orderBy("p_partkey")))
    most = F.when(F.col("asn") < 6, 6).when(F.col("asn") < 30, 4).otherwise(2)
    return ranked.where(F.col("rank") <= most).select(F.col("p_partkey").alias("cluster"), "asn", "rank", F.col("p_size").alias("loc"))


def adjacencies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(a, b, kind): kind 'provider' (a is b's provider) or 'peer' (a < b); each pair once."""
    ases = part_asns(spark, sf_dir).select("asn").distinct()
    a = F.col("asn")
    top = ases.agg(F.max("asn").alias("top"))
    tier2, stub = (a >= 6) & (a < 30), a >= 30
    provs = F.when(tier2, F.array(a % 6, (a * 7 + 1) % 6)).when(stub & (a % 4 == 0), F.array(6 + a % 24, 6 + (a * 5 + 3) % 24, 6 + (a * 11 + 7) % 24)).when(stub, F.array(6 + a % 24, 6 + (a * 5 + 3) % 24))
    provider = ases.select(F.explode(provs).alias("a"), a.alias("b")).distinct()
    peers = F.when(a < 6, F.sequence(F.lit(0), F.lit(5))).when(tier2, F.array(6 + (a - 5) % 24, 6 + (a - 1) % 24)).when(a % 9 == 0, F.array(a + 1))
    peer = ases.select(a.alias("x"), F.explode(peers).alias("y")).where("x <> y").crossJoin(F.broadcast(top)).where("y <= top")
    peer = peer.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    taken = provider.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    peer = peer.join(taken, ["a", "b"], "left_anti")
    return provider.withColumn("kind", F.lit("provider")).unionByName(peer.withColumn("kind", F.lit("peer")))


def links(spark: SparkSession, sf_dir: str, day: int = 1) -> DataFrame:
    """(u, v, as_u, as_v, latency_ms, loss), both directions."""
    c = written(clusters(spark, sf_dir))
    x = c.select(F.col("cluster").alias("u"), F.col("asn").alias("as_u"), F.col("rank").alias("ru"), F.col("loc").alias("lu"))
    y = c.select(F.col("cluster").alias("v"), F.col("asn").alias("as_v"), F.col("rank").alias("rv"), F.col("loc").alias("lv"))
    away = F.abs(F.col("lu") - F.col("lv"))
    inside = x.join(y, (F.col("as_u") == F.col("as_v")) & (F.col("ru") + 1 == F.col("rv"))).select("u", "v", "as_u", "as_v", (1 + away).cast("double").alias("latency_ms"))
    adj = adjacencies(spark, sf_dir).select(F.col("a").alias("as_u"), F.col("b").alias("as_v"))
    most = F.when((F.col("as_u") < 6) & (F.col("as_v") < 6), 3).otherwise(2)
    across = adj.join(x, "as_u").join(y, "as_v").where((F.col("ru") == F.col("rv")) & (F.col("ru") <= most)).select("u", "v", "as_u", "as_v", (3 + away).cast("double").alias("latency_ms"))
    one = inside.unionByName(across)
    both = one.unionByName(one.select(F.col("v").alias("u"), F.col("u").alias("v"), F.col("as_v").alias("as_u"), F.col("as_u").alias("as_v"), "latency_ms"))
    shift = day - 1
    bad = (F.col("u") * 31 + F.col("v") * 17 + shift) % 100 < 8
    return both.withColumn("loss", F.when(bad, ((F.col("u") + F.col("v") + shift) % 10 + 1) / 100.0).otherwise(0.0))


class World:
    """Routes of the planted Internet under the hidden policy."""

    def __init__(self, cl: list[tuple], adj: list[tuple], ln: list[tuple], day: int):
        self.day = day
        self.asn = {c: a for c, a, _, _ in cl}
        self.of: dict[int, list[int]] = defaultdict(list)
        for c, a, _, _ in sorted(cl):
            self.of[a].append(c)
        self.rel: dict[int, dict[int, int]] = defaultdict(dict)  # rel[a][b]: what b is to a: 0 customer, 1 peer, 2 provider
        for a, b, kind in adj:
            self.rel[a][b], self.rel[b][a] = (0, 2) if kind == "provider" else (1, 1)
        self.out: dict[int, dict[int, float]] = defaultdict(dict)
        self.loss: dict[tuple[int, int], float] = {}
        self.cross: dict[tuple[int, int], list[tuple[int, int, float]]] = defaultdict(list)
        for u, v, au, av, ms, p in ln:
            self.out[u][v] = ms
            self.loss[u, v] = p
            if au != av:
                self.cross[au, av].append((u, v, ms))
        self.inner = {u: self._inside(u) for u in self.asn}
        self.table: dict[int, dict[int, tuple[int, ...]]] = {}
        self.walked: dict[tuple[int, int], tuple[tuple[int, ...], float] | None] = {}

    def _inside(self, u: int) -> dict[int, tuple[float, tuple[int, ...]]]:
        done: dict[int, tuple[float, tuple[int, ...]]] = {}
        heap = [(0.0, (u,))]
        while heap:
            ms, path = heapq.heappop(heap)
            if path[-1] not in done:
                done[path[-1]] = (ms, path)
                for v, w in self.out[path[-1]].items():
                    if self.asn[v] == self.asn[u] and v not in done:
                        heapq.heappush(heap, (ms + w, (*path, v)))
        return done

    def _tie(self, a: int, b: int) -> float:
        if a % 3 == 0:
            k = 15 if self.day > 1 and a % 12 == 0 else 13
            return (b * k + a * 7) % 97
        return min(ms for _, _, ms in self.cross[a, b]) if self.cross[a, b] else 1e9

    def _exports(self, b: int, a: int, d: int, learned: int | None) -> bool:
        """Does b tell a of its route to d, learned from a neighbour of that class (None: its own)?"""
        what_a_is = self.rel[b][a]
        if b == d:
            if what_a_is == 2:
                if 6 <= d < 30 and d % 3 == 0 and a != d % 6:
                    return False
                if d >= 30 and d % 4 == 0 and a == 6 + (d * 11 + 7) % 24 and a not in (6 + d % 24, 6 + (d * 5 + 3) % 24):
                    return False
            return True
        if learned == 0:
            return not (6 <= b < 30 and b % 4 == 1 and what_a_is == 1)
        return what_a_is == 0

    def routes(self, d: int) -> dict[int, tuple[int, ...]]:
        """The AS path from every AS to d, once no AS would change its choice."""
        if d in self.table:
            return self.table[d]
        best: dict[int, tuple[int, ...]] = {d: (d,)}
        for _ in range(40):
            fresh = {d: (d,)}
            for a in self.rel:
                if a == d:
                    continue
                options = []
                for b, kind in self.rel[a].items():
                    if b in best and a not in best[b] and self.cross[a, b]:
                        learned = None if b == d else self.rel[b][best[b][1]]
                        if self._exports(b, a, d, learned):
                            rank = 0 if 6 <= a < 30 and a % 4 == 2 and kind == 2 and b == a % 6 else kind
                            options.append((rank, len(best[b]), self._tie(a, b), b))
                if options:
                    b = min(options)[3]
                    fresh[a] = (a, *best[b])
            if fresh == best:
                break
            best = fresh
        self.table[d] = best
        return best

    def walk(self, s: int, t: int) -> tuple[tuple[int, ...], float] | None:
        if (s, t) not in self.walked:
            if len(self.walked) > 400_000:
                self.walked.clear()
            self.walked[s, t] = self._walk(s, t)
        return self.walked[s, t]

    def _walk(self, s: int, t: int) -> tuple[tuple[int, ...], float] | None:
        """(clusters, latency) from s to t: the AS route, left at the nearest exit (or the joint one)."""
        route = self.routes(self.asn[t]).get(self.asn[s])
        if route is None:
            return None
        path, total, u = [s], 0.0, s
        for i in range(len(route) - 1):
            a, b = route[i], route[i + 1]
            late = (min(a, b), max(a, b)) in LATE_PAIRS
            choice = []
            for e, g, ms in self.cross[a, b]:
                if e in self.inner[u]:
                    key = self.inner[u][e][0]
                    if late:
                        ends = [t] if i + 2 == len(route) else [x for x, _, _ in self.cross[b, route[i + 2]]]
                        key += ms + min((self.inner[g][x][0] for x in ends if x in self.inner[g]), default=1e9)
                    choice.append((key, e, g, ms))
            if not choice:
                return None
            _, e, g, ms = min(choice)
            path += list(self.inner[u][e][1][1:]) + [g]
            total += self.inner[u][e][0] + ms
            u = g
        if t not in self.inner[u]:
            return None
        path += list(self.inner[u][t][1][1:])
        return tuple(path), total + self.inner[u][t][0]


def world(spark: SparkSession, sf_dir: str, day: int = 1) -> World:
    got = lambda df: [tuple(r) for r in df.collect()]  # bounded by construction (module docstring)
    return World(got(clusters(spark, sf_dir).select("cluster", "asn", "rank", "loc")), got(adjacencies(spark, sf_dir)), got(links(spark, sf_dir, day).select("u", "v", "as_u", "as_v", "latency_ms", "loss")), day)


HOPS_SCHEMA = "trace_id bigint, pos int, src bigint, dst bigint, cluster bigint, asn int, rtt double, true_ms double"
TRUTH_SCHEMA = "src bigint, dst bigint, path array<bigint>, as_path array<int>, latency_ms double, loss double, back_ms double, back_loss double, back_as_path array<int>"


def traces(spark: SparkSession, w: World, pairs: DataFrame) -> DataFrame:
    """Hops of the true route of each (src, dst) pair. RTT: forward to the hop, the hop's own route back, a little jitter."""
    shared = spark.sparkContext.broadcast(w)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        real = shared.value
        for b in batches:
            rows = []
            for s, t in zip(b["src"].tolist(), b["dst"].tolist(), strict=True):
                got = real.walk(s, t)
                if got is None:
                    continue
                ms = 0.0
                for i, c in enumerate(got[0]):
                    ms += real.out[got[0][i - 1]][c] if i else 0.0
                    back = real.walk(c, s)
                    k = s * 100_003 + t
                    rows.append((k, i + 1, s, t, c, real.asn[c], ms + (back[1] if back else ms) + ((k + i) % 7) / 10, ms))
            yield pd.DataFrame(rows, columns=[x.split()[0] for x in HOPS_SCHEMA.split(", ")])

    return pairs.select("src", "dst").mapInPandas(run, HOPS_SCHEMA)


def truth(spark: SparkSession, w: World, pairs: DataFrame) -> DataFrame:
    """What a predictor should say of each pair, both ways."""
    shared = spark.sparkContext.broadcast(w)

    def side(real: World, s: int, t: int) -> tuple:
        got = real.walk(s, t)
        if got is None:
            return None, None, None, None
        keep, ases = 1.0, []
        for u, v in zip(got[0], got[0][1:], strict=False):
            keep *= 1 - real.loss[u, v]
        for c in got[0]:
            if not ases or ases[-1] != real.asn[c]:
                ases.append(real.asn[c])
        return list(got[0]), ases, got[1], 1 - keep

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            for s, t in zip(b["src"].tolist(), b["dst"].tolist(), strict=True):
                f, r = side(shared.value, s, t), side(shared.value, t, s)
                rows.append((s, t, *f, r[2], r[3], r[1]))
            yield pd.DataFrame(rows, columns=[x.split()[0] for x in TRUTH_SCHEMA.split(", ")])

    return pairs.select("src", "dst").mapInPandas(run, TRUTH_SCHEMA)


def protocol(spark: SparkSession, sf_dir: str, targets: int = TARGETS, sources: int = HELD_OUT) -> DataFrame:
    """(src, dst, use): 'validate' and 'own' pairs of the held-out sources, 'vantage' pairs of all other stubs, 'host' pairs of everybody else.

    Sources are the first clusters of stubs with AS number divisible by 3. Each validates on `targets` destinations drawn
    at random and measures as many others itself. Every other cluster is a host that takes part: it measures `targets`
    drawn destinations of its own, but never the reverse of a validated pair.
    """
    c = written(clusters(spark, sf_dir))
    firsts = c.where("asn >= 30 and rank = 1").select(F.col("cluster").alias("src"), "asn")
    held = firsts.where("asn % 3 = 0").orderBy("asn").limit(sources)
    others = firsts.join(held.select("src"), "src", "left_anti").select("src")
    dst = c.select(F.col("cluster").alias("dst"))
    pairs = held.select("src").crossJoin(F.broadcast(dst)).where("src <> dst")
    w = W.partitionBy("src").orderBy(mixed(F.col("src") * 4099 % 65521 * 32749 % 2147483647 + F.col("dst"), SEED), "dst")
    drawn = pairs.withColumn("r", F.row_number().over(w)).where(F.col("r") <= 2 * targets)
    drawn = drawn.select("src", "dst", F.when(F.col("r") <= targets, "validate").otherwise("own").alias("use"))
    vantage = others.crossJoin(F.broadcast(dst)).where("src <> dst").select("src", "dst", F.lit("vantage").alias("use"))
    back = drawn.where("use = 'validate'").select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    hosts = c.select(F.col("cluster").alias("src")).join(held.select("src"), "src", "left_anti").crossJoin(F.broadcast(dst)).where("src <> dst").join(back, ["src", "dst"], "left_anti")
    hosts = hosts.withColumn("r", F.row_number().over(w)).where(F.col("r") <= targets).select("src", "dst", F.lit("host").alias("use"))
    return drawn.unionByName(vantage).unionByName(hosts)


def probes(spark: SparkSession, sf_dir: str, seen: DataFrame, day: int = 1, sent: int = 100, observers: int = 2) -> DataFrame:
    """(u, v, observer, lost): what `observers` get back of `sent` probes each over links (u, v), drawn by the planted loss."""
    real = links(spark, sf_dir, day).select("u", "v", "loss")
    each = seen.select("u", "v").distinct().join(real, ["u", "v"]).select("u", "v", "loss", F.explode(F.sequence(F.lit(0), F.lit(observers - 1))).alias("observer"))
    each = each.select("u", "v", "loss", "observer", F.explode(F.sequence(F.lit(1), F.lit(sent))).alias("i"))
    draw = mixed((F.col("u") * 4099 + F.col("v") * 613 + F.col("observer") * 131071 + F.col("i") * 7919) % 2147483647, 51) % 10007 / 10007.0
    return each.select("u", "v", "observer", (draw < F.col("loss")).alias("lost"))


#: The topology in SQL, as the head of a WITH clause.
PLANTED_SQL = """kinds AS (SELECT p_brand, p_type, CAST(row_number() OVER (ORDER BY p_brand, p_type) - 1 AS INT) AS asn FROM (SELECT DISTINCT p_brand, p_type FROM part)),
pasn AS (SELECT p_partkey, asn, p_size FROM part JOIN kinds USING (p_brand, p_type)),
clusters AS (SELECT p_partkey AS cluster, asn, rank, p_size AS loc FROM (SELECT *, CAST(row_number() OVER (PARTITION BY asn ORDER BY p_partkey) AS INT) AS rank FROM pasn) WHERE rank <= CASE WHEN asn < 6 THEN 6 WHEN asn < 30 THEN 4 ELSE 2 END),
prov AS (SELECT DISTINCT a, b FROM (SELECT asn % 6 AS a, asn AS b FROM kinds WHERE asn BETWEEN 6 AND 29 UNION ALL SELECT (asn * 7 + 1) % 6, asn FROM kinds WHERE asn BETWEEN 6 AND 29
 UNION ALL SELECT 6 + asn % 24, asn FROM kinds WHERE asn >= 30 UNION ALL SELECT 6 + (asn * 5 + 3) % 24, asn FROM kinds WHERE asn >= 30 UNION ALL SELECT 6 + (asn * 11 + 7) % 24, asn FROM kinds WHERE asn >= 30 AND asn % 4 = 0)),
peer0 AS (SELECT DISTINCT least(x, y) AS a, greatest(x, y) AS b FROM (SELECT k.asn AS x, CAST(r.range AS INT) AS y FROM kinds k, range(6) r WHERE k.asn < 6 UNION ALL SELECT asn, 6 + (asn - 5) % 24 FROM kinds WHERE asn BETWEEN 6 AND 29
 UNION ALL SELECT asn, 6 + (asn - 1) % 24 FROM kinds WHERE asn BETWEEN 6 AND 29 UNION ALL SELECT asn, asn + 1 FROM kinds WHERE asn >= 30 AND asn % 9 = 0) WHERE x <> y AND y <= (SELECT max(asn) FROM kinds)),
adj AS (SELECT a, b, 'provider' AS kind FROM prov UNION ALL SELECT a, b, 'peer' FROM peer0 WHERE NOT EXISTS (SELECT 1 FROM prov q WHERE least(q.a, q.b) = peer0.a AND greatest(q.a, q.b) = peer0.b)),
one AS (SELECT x.cluster AS u, y.cluster AS v, x.asn AS as_u, y.asn AS as_v, CAST(1 + abs(x.loc - y.loc) AS DOUBLE) AS latency_ms FROM clusters x JOIN clusters y ON x.asn = y.asn AND x.rank + 1 = y.rank
 UNION ALL SELECT x.cluster, y.cluster, x.asn, y.asn, CAST(3 + abs(x.loc - y.loc) AS DOUBLE) FROM adj JOIN clusters x ON adj.a = x.asn JOIN clusters y ON adj.b = y.asn AND x.rank = y.rank AND x.rank <= CASE WHEN adj.a < 6 AND adj.b < 6 THEN 3 ELSE 2 END),
plinks AS (SELECT *, CASE WHEN (u * 31 + v * 17) % 100 < 8 THEN ((u + v) % 10 + 1) / 100.0::DOUBLE ELSE 0.0 END::DOUBLE AS loss FROM (SELECT * FROM one UNION ALL SELECT v, u, as_v, as_u, latency_ms FROM one))"""
