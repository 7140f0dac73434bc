"""The evaluation on the planted Internet: one atlas from the traces, held-out pairs, every predictor and application.

Predictors see traces, BGP paths and probe answers only. What is planted (true links, loss, policy, routes) makes these
measurements and is what predictions are compared with. A context is built once for a directory and session, its
tables are kept in the shared folder, and it is built anew where they are gone.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.operators import asgraph, links as L
from routeatlas.operators.traces import as_hops, valid
from routeatlas.plans import expand
from routeatlas.plans import predict as P
from routeatlas.plans.policy import PRESETS, Policy
from routeatlas.plans.relational import PolicyData
from routeatlas.sources import planted

_kept: dict[tuple[str, str], Context] = {}


class Context:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self.world = planted.world(spark, sf_dir)
        self.clusters = written(planted.clusters(spark, sf_dir).select("cluster", "asn", "loc"))
        self.pairs = written(planted.protocol(spark, sf_dir))
        used = self.pairs.where("use <> 'validate'").select("src", "dst", (F.col("use") != "vantage").alias("own"))
        hops = planted.traces(spark, self.world, used.select("src", "dst").distinct()).drop("true_ms").join(used, ["src", "dst"])
        # a pair measured for both planes is two traces
        hops = hops.withColumn("trace_id", F.col("trace_id") * 2 + F.col("own").cast("int")).withColumn("plane", F.when(F.col("own"), "FROM_SRC").otherwise("TO_DST"))
        self.hops = written(valid(hops.withColumn("prefix", F.col("dst")).withColumn("day", F.to_date(F.lit("2024-01-01"))), require_dst=True).drop("own"))
        self._atlas: P.Atlas | None = None
        self._truth: DataFrame | None = None
        self._pred: dict[str, DataFrame] = {}

    @property
    def validation(self) -> DataFrame:
        return self.pairs.where("use = 'validate'").select("src", "dst")

    @property
    def truth(self) -> DataFrame:
        if self._truth is None:
            self._truth = written(planted.truth(self.spark, self.world, self.validation).where("path is not null"))
        return self._truth

    def bgp(self) -> DataFrame:
        """AS paths that every tenth AS announces to all others: (trace_id, apos, asn); ids below 0."""
        rows = [(-(d * 100_000 + a) - 1, i + 1, x) for d in sorted(self.world.rel) for a, path in self.world.routes(d).items() if a % 10 == 1 for i, x in enumerate(path)]
        return self.spark.createDataFrame(rows, "trace_id bigint, apos int, asn int")

    def kept(self, name: str, make) -> DataFrame:
        """A table made at its first use."""
        if name not in self._pred:
            self._pred[name] = written(make())
        return self._pred[name]

    def latencies(self) -> DataFrame:
        """(u, v, latency_ms): half the RTT differences of links on symmetric routes, of the others where there is nothing better."""

        def make() -> DataFrame:
            both = self.kept("symmetric", lambda: L.latency_by_difference(self.hops, L.symmetric_links(self.hops)))
            return both.unionByName(L.latency_by_difference(self.hops).join(both.select("u", "v"), ["u", "v"], "left_anti"))

        return self.kept("latencies", make)

    def losses(self) -> DataFrame:
        """(u, v, loss) as two observers' probes say."""
        seen = L.steps(self.hops).select("u", "v").distinct()
        return self.kept("losses", lambda: L.loss(planted.probes(self.spark, self.sf_dir, seen)).select("u", "v", "loss"))

    def late_pairs(self) -> DataFrame:
        """(a, b, late, early): AS pairs inferred to choose their crossings jointly, from the traces and measured latencies.

        RTT differences err by several milliseconds where routes are asymmetric, so only choices that differ by a millisecond or more vote.
        """

        def make() -> DataFrame:
            w, full = W.partitionBy("trace_id").orderBy("pos"), W.partitionBy("trace_id", "asn")
            h = self.hops.withColumn("first_c", F.min_by("cluster", "pos").over(full)).withColumn("last_c", F.max_by("cluster", "pos").over(full))
            x = h.select("trace_id", F.col("asn").alias("as_a"), F.lead("asn").over(w).alias("as_b"), F.col("first_c").alias("u"), F.col("cluster").alias("egress"), F.lead("cluster").over(w).alias("ingress"), F.lead("last_c").over(w).alias("z")).where("as_b is not null and as_a <> as_b")
            x = x.join(self.latencies().select(F.col("u").alias("egress"), F.col("v").alias("ingress"), F.col("latency_ms").alias("latency")), ["egress", "ingress"])
            inner = L.steps(self.hops).where("as_u = as_v").select("u", "v").distinct().join(self.latencies(), ["u", "v"])
            inner = inner.unionByName(inner.select(F.col("v").alias("u"), F.col("u").alias("v"), "latency_ms", "n")).groupBy("u", "v").agg(F.min("latency_ms").alias("latency_ms"))
            same = inner.select(F.col("u").alias("v"), F.col("v").alias("w"), F.round(F.col("latency_ms") * 1000).cast("long").alias("us"), F.lit(0).alias("kind"), F.lit(0).alias("ecls"))
            near = expand.closure(same).select("v", "w", (F.col("us") / 1000.0).alias("ms"))
            own = self.clusters.select(F.col("cluster").alias("v"), F.col("cluster").alias("w"), F.lit(0.0).alias("ms"))
            return asgraph.late_exit_pairs(x, near.unionByName(own), clear_ms=1.0)

        return self.kept("late", make)

    @property
    def atlas(self) -> P.Atlas:
        if self._atlas is None:
            h = self.hops
            pairs = L.steps(h).withColumn("owner", F.when(F.col("plane") == "FROM_SRC", F.col("src")))
            base = written(pairs.groupBy("u", "v", "owner").agg(F.first("as_u").alias("as_u"), F.first("as_v").alias("as_v"), F.count(F.lit(1)).alias("support")))
            every = base.groupBy("u", "v").agg(F.first("as_u").alias("as_u"), F.first("as_v").alias("as_v"), F.sum("support").alias("support"))
            ln = written(L.annotate(every, self.latencies(), self.losses()))
            ln = written(base.select("u", "v", "owner").join(ln, ["u", "v"]))
            ap = written(as_hops(h).select("trace_id", "apos", "asn", "prefix"))
            bgp = written(self.bgp())
            every = ap.drop("prefix").unionByName(bgp)
            prov = asgraph.strict_providers(every).withColumn("prefix", F.lit(None).cast("long"))
            # of a prefix only traces towards it speak; the AS's own rule holds where they are silent
            prov = prov.unionByName(asgraph.strict_providers(ap, "prefix").withColumn("prefix", F.col("prefix").cast("long")).select("asn", "provider", "prefix"))
            late = self.late_pairs().select("a", "b")
            late = late.unionByName(late.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
            data = PolicyData(
                triples=written(asgraph.triples(ap.drop("prefix"), bgp)), degrees=written(asgraph.degrees(every)), preferences=written(asgraph.preferences(every)),
                providers=written(prov), late=written(late), relationships=written(asgraph.relationships(every)),
            )
            self._atlas = P.Atlas(ln, self.clusters, data)
        return self._atlas

    def answered(self, policy: Policy, prefixes: bool = False) -> DataFrame:
        """Forward predictions of the validation pairs; with prefixes each destination cluster is asked as its own prefix."""
        asked = self.validation.withColumn("prefix", F.col("dst")) if prefixes else self.validation
        return P.route(self.atlas, asked, policy)

    def predicted(self, preset: str) -> DataFrame:
        """Forward predictions of the validation pairs under a preset."""
        return self.kept(preset, lambda: self.answered(PRESETS[preset]))

    def round_trips(self, preset: str = "full") -> DataFrame:
        return self.kept(f"both {preset}", lambda: P.both_ways(self.atlas, self.validation, PRESETS[preset]))

    def out_hops(self) -> DataFrame:
        return self.hops.where("plane = 'FROM_SRC'")

    def in_hops(self) -> DataFrame:
        return self.hops.where("plane = 'TO_DST'")


def context(spark: SparkSession, sf_dir: str) -> Context:
    key = (spark.sparkContext.applicationId, sf_dir)
    have = _kept.get(key)
    if have is not None:
        where = spark._jvm.org.apache.hadoop.fs.Path(have.pairs.inputFiles()[0])
        if where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where):
            return have
    _kept.clear()
    _kept[key] = Context(spark, sf_dir)
    return _kept[key]
