"""Similarity and stationarity of paths and of loss, accuracy of predictions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

QUANTILES = (0.1, 0.25, 0.5, 0.75, 0.9, 0.95, 1.0)


def jaccard(a: Column, b: Column) -> Column:
    """Similarity of two paths as sets, order ignored; null for two empty paths."""
    return F.size(F.array_intersect(a, b)) / F.nullif(F.size(F.array_union(a, b)), F.lit(0))


def consecutive(hops: DataFrame, level: str = "cluster") -> DataFrame:
    """(src, trace_id, similarity) of each trace with its source's previous one."""
    sets = hops.groupBy("trace_id").agg(F.first("src").alias("src"), F.first("day").alias("day"), F.collect_set(level).alias("set"))
    w = W.partitionBy("src").orderBy("day", "trace_id")
    return sets.withColumn("before", F.lag("set").over(w)).where("before is not null").select("src", "trace_id", jaccard(F.col("set"), F.col("before")).alias("similarity"))


def between_days(a: DataFrame, b: DataFrame) -> DataFrame:
    """(src, dst, similarity, same) of two days' paths."""
    return a.join(b.select("src", "dst", F.col("path").alias("later")), ["src", "dst"]).select("src", "dst", jaccard(F.array_distinct("path"), F.array_distinct("later")).alias("similarity"), (F.col("path") == F.col("later")).alias("same"))


def histogram(df: DataFrame, width: float = 0.05) -> DataFrame:
    """(bin, n): the last bin is closed at 1."""
    last = round(1 / width) - 1
    return df.where("similarity is not null").groupBy(F.least(F.floor(F.col("similarity") / width + 1e-9), F.lit(last)).cast("int").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def shares(df: DataFrame) -> DataFrame:
    """(n, ge75, ge90, same): shares of pairs at least so similar."""
    s = F.col("similarity")
    return df.where("similarity is not null").agg(F.count(F.lit(1)).alias("n"), *[F.round(F.avg((s >= x).cast("double")), 6).alias(n) for x, n in ((0.75, "ge75"), (0.9, "ge90"), (1.0, "same"))])


def loss_persistence(buckets: DataFrame, lags: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """(lag, n, still): of (path, bucket, lossy) rows lossy at a bucket and probed `lag` buckets on, the share still lossy."""
    later = buckets.select("path", F.col("bucket").alias("later"), F.col("lossy").alias("then"))
    tried = buckets.where("lossy").select("path", F.explode(F.array(*[F.struct(F.lit(k).alias("lag"), (F.col("bucket") + k).alias("later")) for k in lags])).alias("x")).select("path", "x.lag", "x.later")
    return tried.join(later, ["path", "later"]).groupBy("lag").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.col("then").cast("double")), 6).alias("still"))


def accuracy(pred: DataFrame, truth: DataFrame, keys: tuple[str, ...] = ("src", "dst"), by: tuple[str, ...] = ()) -> DataFrame:
    """(n, exact, same_length, answered, cluster_exact, cluster_similarity) of predicted against true paths."""
    t = truth.select(*keys, F.col("as_path").alias("true_as"), F.col("path").alias("true_path"))
    p = pred if "path" in pred.columns else pred.withColumn("path", F.lit(None).cast("array<bigint>"))
    met = t.join(p.select(*keys, *by, "as_path", "path"), list(keys), "left")
    avg = lambda c: F.round(F.avg(F.coalesce(c.cast("double"), F.lit(0.0))), 6)
    return met.groupBy(*by).agg(
        F.count(F.lit(1)).alias("n"), avg(F.col("as_path").eqNullSafe(F.col("true_as"))).alias("exact"), avg(F.size("as_path") == F.size("true_as")).alias("same_length"), avg(F.col("as_path").isNotNull()).alias("answered"),
        avg(F.col("path").eqNullSafe(F.col("true_path"))).alias("cluster_exact"), F.round(F.avg(jaccard(F.col("path"), F.col("true_path"))), 6).alias("cluster_similarity"),
    )


def coverage_gap(truth: DataFrame, links: DataFrame) -> DataFrame:
    """(n, gap): share of true paths with a link that the atlas lacks; accuracy can't exceed 1 - gap."""
    pairs = truth.select("src", "dst", F.explode(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path")), lambda a, b: F.struct(a.alias("u"), b.alias("v")))).alias("s")).select("src", "dst", "s.u", "s.v")
    met = pairs.join(links.select("u", "v").distinct().withColumn("have", F.lit(True)), ["u", "v"], "left")
    per = met.groupBy("src", "dst").agg(F.bool_or(F.col("have").isNull()).alias("lacks"))
    return per.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.col("lacks").cast("double")), 6).alias("gap"))


def error_quantiles(df: DataFrame, estimate: str, real: str, by: tuple[str, ...] = (), below: float | None = None) -> DataFrame:
    """Pairs asked and pairs n with an estimate; over these n, fixed quantiles of the absolute error and the share below a bound.

    Techniques that answer different pairs are only comparable on the pairs that all of them answer.
    """
    err = F.abs(F.col(estimate) - F.col(real))
    aggs = [F.count(F.lit(1)).alias("asked"), F.count(err).alias("n"), *[F.round(F.percentile(err, F.lit(q)), 6).alias(f"q{round(q * 100)}") for q in QUANTILES]]
    if below is not None:
        aggs.append(F.round(F.avg(F.when(err.isNotNull(), (err < below).cast("double"))), 6).alias("below"))
    return df.groupBy(*by).agg(*aggs)


def closest_overlap(df: DataFrame, estimate: str, real: str, k: int = 10) -> DataFrame:
    """(src, overlap): of the k truly closest destinations of each source, how many are among the k estimated closest; ties by id."""
    w = lambda c: W.partitionBy("src").orderBy(F.col(c).asc_nulls_last(), "dst")
    ranked = df.select("src", (F.row_number().over(w(estimate)) <= k).alias("e"), (F.row_number().over(w(real)) <= k).alias("r"))
    return ranked.groupBy("src").agg(F.count_if(F.col("e") & F.col("r")).alias("overlap"))


def sibling_share(rel: DataFrame, deg: DataFrame, top: int = 100) -> DataFrame:
    """(edges, siblings, share) among the `top` ASes of highest degree."""
    best = deg.orderBy(F.desc("degree"), "asn").limit(top).select("asn")
    e = rel.where("a < b").join(best.select(F.col("asn").alias("a")), "a").join(best.select(F.col("asn").alias("b")), "b")
    return e.agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("kind") == "sibling").alias("siblings")).withColumn("share", F.round(F.col("siblings") / F.nullif(F.col("edges"), F.lit(0)), 6))


def partial_failures(outcomes: DataFrame, low: float = 0.1) -> DataFrame:
    """(dst, round, down): rounds in which at least a tenth of the sources can't reach a destination and at least a tenth can."""
    per = outcomes.groupBy("dst", "round").agg(F.round(F.avg(F.col("down").cast("double")), 6).alias("down"))
    return per.where((F.col("down") >= low) & (F.col("down") <= 1 - low))
