"""What an atlas weighs, how it grows, what measuring costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def entries(bundle: dict[str, DataFrame]) -> DataFrame:
    """(dataset, entries): one counting row for each dataset."""
    out = None
    for name, df in bundle.items():
        one = df.agg(F.count(F.lit(1)).alias("entries")).select(F.lit(name).alias("dataset"), "entries")
        out = one if out is None else out.unionByName(one)
    return out


def delta_entries(deltas: dict[str, DataFrame]) -> DataFrame:
    """(dataset, op, entries) of the deltas between two days."""
    out = None
    for name, d in deltas.items():
        one = d.groupBy("op").agg(F.count(F.lit(1)).alias("entries")).select(F.lit(name).alias("dataset"), "op", "entries")
        out = one if out is None else out.unionByName(one)
    return out


def middle_share(triples: DataFrame, ases: DataFrame) -> DataFrame:
    """(middles, ases, share): how many ASes are the middle of some triple."""
    m = triples.agg(F.count_distinct("a2").alias("middles"))
    return m.crossJoin(ases.agg(F.count_distinct("asn").alias("ases"))).withColumn("share", F.round(F.col("middles") / F.col("ases"), 6))


def probe_cost(hops: DataFrame, bytes_per_probe: int = 1000) -> DataFrame:
    """(day, src, probes, bytes): measurement load."""
    return hops.groupBy("day", "src").agg(F.count(F.lit(1)).alias("probes"), (F.count(F.lit(1)) * bytes_per_probe).alias("bytes"))


def prune(links: DataFrame, min_support: int) -> DataFrame:
    """Links seen at least min_support times."""
    return links.where(F.col("support") >= min_support)


def alternatives(hops: DataFrame) -> DataFrame:
    """(design, entries, answerable): what each design ships and which share of (source, destination) pairs it answers.

    Designs: the link atlas, the path atlas, a source's own view alone, and uncoordinated sharing of own views.
    """
    w_pairs = hops.select("src", "dst").distinct()
    n = w_pairs.count()
    src, dst = hops.select("src").distinct().count(), hops.select("dst").distinct().count()
    from routeatlas.operators.links import steps

    links, path_hops = steps(hops).select("u", "v").distinct().count(), hops.count()
    own = path_hops / max(src, 1)
    rows = [("link atlas", float(links), 1.0), ("path atlas", float(path_hops), 1.0), ("own view", own, n / max(src * dst, 1)), ("uncoordinated", own * src, n / max(src * dst, 1))]
    return hops.sparkSession.createDataFrame(rows, "design string, entries double, answerable double")
