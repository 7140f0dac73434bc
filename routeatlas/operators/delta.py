"""Keeping an atlas fresh: deltas between days, their application, the refresh plan, chunks and growth."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Which datasets change daily; the others are reissued monthly.
DAILY = ("links", "loss", "triples")
MONTHLY = ("prefix_cluster", "prefix_as", "degrees", "preferences", "providers")


def diff(prev: DataFrame, cur: DataFrame, keys: list[str], loss_mode: str = "value") -> DataFrame:
    """op ('-' or '+') and the row: entries that vanished and entries that are new, a changed value counting as both.

    loss_mode 'flip': a change of the value column matters only between zero and not zero. Keys and values are
    compared null-safely. One keyed full outer join; none is shuffled if both are bucketed by key.
    """
    values = [c for c in cur.columns if c not in keys]
    p = prev.select(*keys, F.struct(F.lit(1).alias("have"), *values).alias("old"))
    c = cur.select(*[F.col(k).alias(f"__{k}") for k in keys], F.struct(F.lit(1).alias("have"), *values).alias("new"))
    on = F.lit(True)
    for k in keys:
        on = on & F.col(k).eqNullSafe(F.col(f"__{k}"))
    met = p.join(c, on, "full_outer")
    same = F.lit(True)
    for v in values:
        a, b = F.col(f"old.{v}"), F.col(f"new.{v}")
        same = same & ((F.coalesce(a, F.lit(0)) > 0).eqNullSafe(F.coalesce(b, F.lit(0)) > 0) if loss_mode == "flip" else a.eqNullSafe(b))
    changed = met.where(F.col("old").isNull() | F.col("new").isNull() | ~same)
    drop = F.when(F.col("old").isNotNull(), F.struct(F.lit("-").alias("op"), *keys, *[F.col(f"old.{v}").alias(v) for v in values]))
    add = F.when(F.col("new").isNotNull(), F.struct(F.lit("+").alias("op"), *[F.col(f"__{k}").alias(k) for k in keys], *[F.col(f"new.{v}").alias(v) for v in values]))
    return changed.select(F.explode(F.filter(F.array(drop, add), lambda x: x.isNotNull())).alias("x")).select("x.*")


def apply(prev: DataFrame, delta: DataFrame, keys: list[str]) -> DataFrame:
    """The new atlas: prev without the removed keys, plus the added rows. apply(prev, diff(prev, cur)) = cur."""
    gone = delta.where("op = '-'").select(*[F.col(k).alias(f"__{k}") for k in keys])
    on = F.lit(True)
    for k in keys:
        on = on & F.col(k).eqNullSafe(F.col(f"__{k}"))
    return prev.join(gone, on, "left_anti").unionByName(delta.where("op = '+'").drop("op"))


def plan(day: int) -> list[tuple[str, str]]:
    """What is sent on a day: deltas of the daily datasets, the monthly ones whole on the first of each 30 days."""
    return [(d, "delta") for d in DAILY] + ([(d, "full") for d in MONTHLY] if day % 30 == 0 else [])


def first_seen(observations: DataFrame, keys: list[str], order: str) -> DataFrame:
    """Growth: entries added by each further vantage point in `order`, and the running total."""
    first = observations.groupBy(*keys).agg(F.min(order).alias(order))
    per = first.groupBy(order).agg(F.count(F.lit(1)).alias("added"))
    every = observations.select(order).distinct().join(per, order, "left").select(order, F.coalesce("added", F.lit(0)).alias("added"))
    return every.withColumn("total", F.sum("added").over(W.orderBy(order).rowsBetween(W.unboundedPreceding, 0)))


def extrapolate(base: float, added: float, per: float, total: float) -> float:
    """Entries expected when `total` vantage points report, from `added` by `per` of them: linear."""
    return base + added * total / per


def chunks(spark: SparkSession, path: str, mb: int = 1) -> DataFrame:
    """Manifest of an atlas directory as fixed pieces named by content: (file, piece, bytes, sha256)."""
    size = mb * 1_000_000
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").load(path)
    pieces = files.select(F.element_at(F.split("path", "/"), -1).alias("file"), "content", F.explode(F.sequence(F.lit(0), F.greatest(F.floor((F.col("length") - 1) / size), F.lit(0)).cast("int"))).alias("piece"))
    body = F.substring(F.col("content"), F.col("piece") * size + 1, F.lit(size))
    return pieces.select("file", "piece", F.length(body).alias("bytes"), F.sha2(body, 256).alias("sha256"))
