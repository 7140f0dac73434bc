"""What an application calls: an atlas that answers path queries, takes a client's own traces, and is visible to SQL."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from routeatlas.operators import links as L
from routeatlas.operators import prefix as X
from routeatlas.plans import broadcast, expand, predict
from routeatlas.plans.policy import PRESETS, Policy
from routeatlas.sources.tables import small


class PathAtlas:
    """An atlas with its policy tables; prefixes (base, len, asn) and prefix clusters (base, len, cluster) answer queries by address."""

    def __init__(self, spark: SparkSession, atlas: predict.Atlas, prefixes: DataFrame | None = None, prefix_clusters: DataFrame | None = None):
        self.spark, self.atlas, self.prefixes, self.prefix_clusters = spark, atlas, prefixes, prefix_clusters

    def query(self, pairs: DataFrame, policy: Policy = PRESETS["full"]) -> DataFrame:
        """(src, dst) clusters to forward and reverse paths, latency and loss; unreached pairs keep nulls and a reason.

        src = dst is the empty route: one cluster, no hops, no latency.
        """
        ends = pairs.select("src", "dst").distinct()
        return predict.both_ways(self.atlas, ends, policy)

    def query_ips(self, pairs: DataFrame, policy: Policy = PRESETS["full"]) -> DataFrame:
        """(src_ip, dst_ip) addresses; unmapped ones are kept with reason 'unmapped'."""
        ips = pairs.select(F.explode(F.array("src_ip", "dst_ip")).alias("ip")).distinct()
        got = X.longest_match(ips, self.prefixes).join(small(self.prefix_clusters.select("base", "len", "cluster")), ["base", "len"], "left").select("ip", "cluster")
        side = lambda c, n: got.select(F.col("ip").alias(c), F.col("cluster").alias(n))
        met = pairs.join(side("src_ip", "src"), "src_ip", "left").join(side("dst_ip", "dst"), "dst_ip", "left")
        known = met.where("src is not null and dst is not null")
        out = known.join(self.query(known, policy), ["src", "dst"], "left")
        return out.unionByName(met.where("src is null or dst is null").withColumn("reason", F.lit("unmapped")), allowMissingColumns=True)

    def augment(self, traces: DataFrame) -> PathAtlas:
        """A client's own hops (trace_id, pos, src, cluster, asn, rtt) as links of its own plane."""
        own = L.steps(traces.withColumn("plane", F.lit("FROM_SRC"))).groupBy("u", "v", F.col("src").alias("owner")).agg(F.first("as_u").alias("as_u"), F.first("as_v").alias("as_v"), F.count(F.lit(1)).alias("support"))
        lat = L.latency_by_difference(traces)
        known = self.atlas.links.groupBy("u", "v").agg(F.min("latency_ms").alias("known_ms"), F.max("loss").alias("loss"))
        rows = own.join(lat.select("u", "v", "latency_ms"), ["u", "v"], "left").join(known, ["u", "v"], "left")
        rows = rows.withColumn("latency_ms", F.coalesce("known_ms", "latency_ms", F.lit(0.0))).withColumn("loss", F.coalesce("loss", F.lit(0.0))).withColumn("latency_guessed", F.lit(False)).drop("known_ms")
        ends = rows.select(F.col("u").alias("cluster"), F.col("as_u").alias("asn")).unionByName(rows.select(F.col("v").alias("cluster"), F.col("as_v").alias("asn")))
        clusters = self.atlas.clusters.select("cluster", "asn").unionByName(ends).dropDuplicates(["cluster"])
        more = replace(self.atlas, links=self.atlas.links.unionByName(rows, allowMissingColumns=True), clusters=clusters)
        return PathAtlas(self.spark, more, self.prefixes, self.prefix_clusters)

    def serve(self, answers: str, policy: Policy = PRESETS["full"]):
        """A foreachBatch function for a stream of (src, dst, ...) requests of hosts without an atlas: answers go to Parquet by batch, once each."""

        def answer(batch: DataFrame, batch_id: int) -> None:
            got = self.query(batch, policy).select("src", "dst", "path", "as_path", "rtt_ms", "loss", "reason")
            batch.join(got, ["src", "dst"], "left").write.mode("overwrite").parquet(f"{answers}/batch={batch_id}")

        return answer

    def register(self, prefix: str = "atlas") -> None:
        """Temp views of all datasets, and the table function predict_path(src, dst) for LATERAL joins.

        The function holds the graph in each worker, so it is offered for atlases below the broadcast solver's bound only.
        """
        views = {"links": self.atlas.links, "clusters": self.atlas.clusters}
        for name in ("triples", "degrees", "preferences", "providers", "relationships"):
            if (df := getattr(self.atlas.data, name)) is not None:
                views[name] = df
        for name, df in views.items():
            df.createOrReplaceTempView(f"{prefix}_{name}")
        policy = PRESETS["full"]
        edges = expand.up_down(self.atlas.links, self.atlas.data.relationships, policy, self.atlas.data.late)
        if edges.limit(broadcast.MOST_EDGES + 1).count() > broadcast.MOST_EDGES:
            return
        graph = self.spark.sparkContext.broadcast((broadcast.load(edges, policy, self.atlas.data), {r[0]: r[1] for r in self.atlas.clusters.select("cluster", "asn").collect()}))

        @udtf(returnType="path string, as_path string, latency_ms double, as_hops int")
        class PredictPath:
            def __init__(self):
                self.solved: dict[int, dict[int, tuple]] = {}

            def eval(self, src: int, dst: int):
                real, asn = graph.value
                if dst not in asn:
                    return
                if dst not in self.solved:
                    self.solved = {dst: {row[3]: row for row in real.solve(dst, None, asn[dst])}}
                row = self.solved[dst].get((src + 1) * expand.PLANE + src) or self.solved[dst].get(src)
                if row is not None:
                    ids = [n % expand.LAYER for n in row[13]]
                    path = [c for i, c in enumerate(ids) if i == 0 or ids[i - 1] != c]
                    yield "-".join(map(str, path)), "-".join(map(str, row[12])), row[10] / 1000, row[6] + row[9]

        self.spark.udtf.register("predict_path", PredictPath)
