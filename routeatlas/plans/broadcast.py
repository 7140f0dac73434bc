"""The same search with the whole graph in every worker: one heap for each level and destination, no shuffle.

For atlases below a checked number of edges. Destinations are dealt to tasks; labels equal the relational solver's.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeatlas.plans.expand import LAYER, PLANE
from routeatlas.plans.policy import Policy
from routeatlas.plans.relational import PolicyData

#: Edges up to which the graph is sent to every worker.
MOST_EDGES = 5_000_000

SCHEMA = "dst bigint, prefix bigint, das int, node bigint, asn int, cls int, hops int, worse int, exit_us bigint, pending int, latency_us bigint, next_as int, as_path array<int>, path array<bigint>"


class Graph:
    def __init__(self, edges: list, policy: Policy, triples=(), degrees=None, preferences=(), providers=()):
        self.into: dict[int, list[tuple]] = defaultdict(list)
        self.asn: dict[int, int] = {}
        for v, w, av, aw, us, kind, ecls in edges:
            self.into[w].append((v, us, kind, ecls))
            self.asn[v], self.asn[w] = av, aw
        self.policy = policy
        self.triples = set(triples) if policy.export == "triples" else None
        self.degrees = degrees
        self.better = set(preferences) if policy.prefer == "observed" else None
        self.providers: dict[tuple, set[int]] = defaultdict(set)
        for asn, prefix, provider in providers:
            self.providers[asn, prefix].add(provider)

    def allowed(self, a: int, b: int, beyond: int | None, das: int, prefix: int | None, as_path: tuple) -> bool:
        """May AS a enter b, whose route goes on to `beyond`?"""
        p = self.policy
        if p.forbid_as_repeat and a in as_path:
            return False
        if self.triples is not None and beyond is not None and (a, b, beyond) not in self.triples:
            if self.degrees is None or self.degrees.get(b, 0) > p.triple_min_degree:
                return False
        if p.providers != "none" and beyond is None and b == das:
            own = self.providers.get((das, prefix)) if p.providers == "prefix" and prefix is not None else None
            rule = own or self.providers.get((das, None))
            if rule and a not in rule:
                return False
        return True

    def solve(self, dst: int, prefix: int | None, das: int, asked: frozenset[int] | None = None) -> Iterator[tuple]:
        """Labels of one destination: of all nodes, or of the asked ones only.

        With asked nodes, planes that hold none of them are not entered (nothing leads out of them), and the search
        ends when each asked node of the highest plane it is asked in has its label.
        """
        p = self.policy
        planes = None if asked is None else {n // PLANE for n in asked} | {0}
        open_ = None
        if asked is not None:
            best = {}
            for n in asked:
                if n in self.asn or n == dst:
                    best[n % LAYER] = max(best.get(n % LAYER, n), n)
            open_ = set(best.values())
            if not open_:
                return
        early = int(p.exit == "early")
        by_next = p.label_key == "node_next_as"
        # a label: (worse, exit, pending, latency, path, next_as, as_path)
        pool: dict[tuple[int, int], dict[tuple, tuple]] = {(0, 0): {(dst, None): (0, 0, 0, 0, (dst,), None, (das,))}}
        settled: dict[object, tuple] = {}

        def offer(level: tuple[int, int], node: int, label: tuple) -> None:
            at = pool.setdefault(level, {})
            k = (node, label[5])
            if k not in at or _cost(label) < _cost(at[k]):
                at[k] = label

        while pool:
            level = min(pool)
            cls, hops = level
            seeds = {k: v for k, v in pool.pop(level).items() if (k if by_next else k[0]) not in settled}
            if self.better is not None:
                options: dict[tuple[int, int], set] = defaultdict(set)
                for (node, nxt) in seeds:
                    options[node // PLANE, self.asn.get(node, das)].add(nxt)
                worse = {}
                for (plane, a), nexts in options.items():
                    for x in nexts:
                        worse[plane, a, x] = sum(((a, y, x) in self.better) - ((a, x, y) in self.better) for y in nexts)
                seeds = {(node, nxt): (worse[node // PLANE, self.asn.get(node, das), nxt], *label[1:]) for (node, nxt), label in seeds.items()}
            heap = [(_cost(label), node, label) for (node, _), label in seeds.items()]
            heapq.heapify(heap)
            new = []
            while heap:
                _, node, label = heapq.heappop(heap)
                key = (node, label[5]) if by_next else node
                if key in settled:
                    continue
                settled[key] = label
                new.append((node, label))
                if asked is None or node in asked:
                    yield (dst, prefix, das, node, self.asn.get(node, das), cls, hops, label[0], label[1], label[2], label[3], label[5], list(label[6]), list(label[4]))
                    if open_ is not None:
                        open_.discard(node)
                        if not open_:
                            return
                worse, exit_us, pending, latency, path, nxt, as_path = label
                for v, us, kind, ecls in self.into.get(node, ()):
                    if planes is not None and v // PLANE not in planes:
                        continue
                    if kind == 0:
                        c = (worse, exit_us + us * early, pending, latency + us, (v, *path), nxt, as_path)
                        heapq.heappush(heap, (_cost(c), v, c))
                    elif kind == 1 and self.allowed(self.asn[v], self.asn[node], nxt, das, prefix, as_path):
                        c = (0, exit_us + us * early, pending + 1, latency + us, (v, *path), self.asn[node], (self.asn[v], *as_path))
                        if max(cls, ecls) == cls:
                            heapq.heappush(heap, (_cost(c), v, c))
                        else:
                            offer((max(cls, ecls), hops), v, c)
            for node, (worse, exit_us, pending, latency, path, nxt, as_path) in new:
                if hops + pending + 1 > p.max_hops:
                    continue
                for v, us, kind, ecls in self.into.get(node, ()):
                    if planes is not None and v // PLANE not in planes:
                        continue
                    if kind == 2 and self.allowed(self.asn[v], self.asn[node], nxt, das, prefix, as_path):
                        offer((max(cls, ecls), hops + pending + 1), v, (0, 0, 0, latency + us, (v, *path), self.asn[node], (self.asn[v], *as_path)))


def _cost(label: tuple) -> tuple:
    return (*label[:4], len(label[4]), label[4])


def load(edges: DataFrame, policy: Policy, data: PolicyData) -> Graph:
    """The graph and policy tables as plain Python; only after their size was checked."""
    got = lambda df, *cols: [tuple(r) for r in df.select(*cols).collect()] if df is not None else []
    prov = data.providers
    if prov is not None and "prefix" not in prov.columns:
        prov = prov.withColumn("prefix", F.lit(None).cast("long"))
    return Graph(
        got(edges, "v", "w", "as_v", "as_w", "us", "kind", "ecls"), policy,
        got(data.triples, "a1", "a2", "a3"), dict(got(data.degrees, "asn", "degree")) if data.degrees is not None else None,
        got(data.preferences, "a1", "better", "worse"), got(prov, "asn", "prefix", "provider") if policy.providers != "none" else (),
    )


def solve(edges: DataFrame, dsts: DataFrame, policy: Policy, data: PolicyData, parts: int | None = None) -> DataFrame:
    """Labels of dsts (dst, prefix, das[, asked]); asked: the nodes whose labels are wanted, null or absent: all."""
    spark = edges.sparkSession
    graph = spark.sparkContext.broadcast(load(edges, policy, data))
    n = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [c.split()[0] for c in SCHEMA.split(", ")]
        for b in batches:
            for dst, prefix, das, asked in zip(b["dst"], b["prefix"], b["das"], b["asked"], strict=True):
                wanted = None if asked is None else frozenset(int(n) for n in asked)
                rows = list(graph.value.solve(int(dst), None if pd.isna(prefix) else int(prefix), int(das), wanted))
                out = pd.DataFrame(rows, columns=names)
                out["next_as"] = out["next_as"].astype("Int32")
                out["prefix"] = out["prefix"].astype("Int64")
                yield out

    cols = dsts.select(F.col("dst").cast("long").alias("dst"), F.col("prefix").cast("long").alias("prefix"), F.col("das").cast("int").alias("das"), (F.col("asked") if "asked" in dsts.columns else F.lit(None)).cast("array<bigint>").alias("asked"))
    return cols.repartition(n, "dst").mapInPandas(run, SCHEMA)
