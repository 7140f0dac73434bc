"""Addresses, prefixes and the random probing plan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.sources.tables import small

#: Fixed values of the engine-portable mixing arithmetic.
MIX_A, MIX_B, MIX_M = 2654435761, 40503, 4294967296


def mixed(key: Column, seed: int) -> Column:
    """A seeded pseudo-random integer below 2^32 from a key below 2^31; the same in every engine."""
    return (key.cast("long") * MIX_A + seed * MIX_B) % MIX_M


def ip_number(text: Column) -> Column:
    """Dotted IPv4 text to its number."""
    p = F.split(text, r"\.")
    part = lambda i: F.get(p, i).cast("long")
    return part(0) * 16777216 + part(1) * 65536 + part(2) * 256 + part(3)


def ip_text(number: Column) -> Column:
    n = number.cast("long")
    return F.concat_ws(".", *[F.pmod(F.shiftright(n, s), F.lit(256)).cast("string") for s in (24, 16, 8, 0)])


def longest_match(ips: DataFrame, prefixes: DataFrame) -> DataFrame:
    """ips (ip) with base, len and asn of the longest matching prefix; unmatched ips keep nulls.

    One equi-join on the shifted address for each prefix length that occurs: each address is exploded to those
    lengths (33 at most), so no range join is needed. The prefix table is broadcast if small.
    """
    lengths = sorted(r[0] for r in prefixes.select("len").distinct().collect())  # at most 33
    key = lambda ip, n: F.shiftright(ip.cast("long"), 32 - n)
    wide = prefixes.withColumn("k", F.expr("shiftright(cast(base as bigint), 32 - len)"))
    tried = ips.select("ip", F.explode(F.array(*[F.struct(F.lit(n).alias("len"), key(F.col("ip"), n).alias("k")) for n in lengths])).alias("t")).select("ip", "t.len", "t.k")
    met = tried.join(small(wide.select("len", "k", "base", "asn"), 500_000), ["len", "k"]).groupBy("ip").agg(F.max(F.struct("len", "asn", "base")).alias("m"))
    return ips.join(met, "ip", "left").select("ip", F.col("m.base").alias("base"), F.col("m.len").alias("len"), F.col("m.asn").alias("asn"))


def range_match(ips: DataFrame, prefixes: DataFrame) -> DataFrame:
    """The same by a theta join; the naive form to compare with."""
    p = prefixes.select("base", "len", "asn", (F.col("base") + F.expr("shiftleft(cast(1 as bigint), 32 - len)") - 1).alias("top"))
    met = ips.join(F.broadcast(p), F.col("ip").between(F.col("base"), F.col("top"))).groupBy("ip").agg(F.max(F.struct("len", "asn", "base")).alias("m"))
    return ips.join(met, "ip", "left").select("ip", F.col("m.base").alias("base"), F.col("m.len").alias("len"), F.col("m.asn").alias("asn"))


def to_cluster(hops: DataFrame) -> DataFrame:
    """(dst, prefix, cluster, n): the last responding cluster seen most often on traces to a prefix; ties to the smaller id."""
    last = hops.where("cluster is not null").groupBy("trace_id").agg(F.max_by(F.struct("dst", "prefix", "cluster"), "pos").alias("e"))
    n = last.groupBy("e.dst", "e.prefix", "e.cluster").agg(F.count(F.lit(1)).alias("n"))
    return n.groupBy("dst", "prefix").agg(F.max_by(F.struct("cluster", "n"), F.struct(F.col("n"), -F.col("cluster"))).alias("b")).select("dst", "prefix", "b.cluster", "b.n")


def random_targets(clients: DataFrame, prefixes: DataFrame, n: int, seed: int, day: int) -> DataFrame:
    """(client, prefix, day): n prefixes drawn uniformly for each client, anew every day.

    Each client starts at its own place in one seeded order of the prefixes and strides through it, so the draw is
    an equi-join on ranks: clients x n rows, never clients x prefixes.
    """
    ranked = prefixes.withColumn("r", F.row_number().over(W.orderBy(mixed(F.col("prefix"), seed + day), "prefix")) - 1)
    total = ranked.agg(F.count(F.lit(1)).alias("total"))
    draws = clients.crossJoin(F.broadcast(total)).select("client", "total", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("i")).where("i < total")
    spot = F.pmod(mixed(F.col("client"), seed * 31 + day) + F.col("i"), F.col("total")).cast("int")
    return draws.withColumn("r", spot).join(ranked, "r").select("client", "prefix", F.lit(day).alias("day"))
