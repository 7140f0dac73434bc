"""Routers and PoPs: alias merging and clustering of interfaces inside an AS."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeatlas.operators.components import connected_components


def merge_aliases(pairs: DataFrame, interfaces: DataFrame) -> DataFrame:
    """(interface, router, asn): alias pairs (a, b) joined into routers; all interfaces of a router get its majority AS."""
    comp = connected_components(pairs, "a", "b")
    named = interfaces.join(comp.select(F.col("node").alias("interface"), "component"), "interface", "left").select("interface", "asn", F.coalesce("component", "interface").alias("router"))
    votes = named.groupBy("router", "asn").agg(F.count(F.lit(1)).alias("n"))
    major = votes.groupBy("router").agg(F.max_by("asn", F.struct("n", -F.col("asn"))).alias("asn"))
    return named.select("interface", "router").join(major, "router").select("interface", "router", "asn")


def cluster(interfaces: DataFrame, aliases: DataFrame | None = None, use: tuple[str, ...] = ("alias", "name", "reverse"), tol: int = 1) -> DataFrame:
    """(interface, asn, cluster): interfaces of one AS joined by alias, by location in the name, or by like reverse path lengths.

    interfaces: (interface, asn, location, reverse array<int>), reverse: path lengths back to each vantage point.
    Never merges across ASes. Likeness is found by equal location or by equal vectors of lengths over tol + 1, so only equi-joins occur:
    every interface is linked to the smallest one of its key, not to all.
    """
    keys = []
    if "name" in use:
        keys.append(interfaces.where("location is not null").select("asn", "interface", F.concat(F.lit("n"), F.col("location").cast("string")).alias("k")))
    if "reverse" in use:
        bands = F.concat_ws(",", F.transform("reverse", lambda x: F.floor(x / (tol + 1)).cast("string")))
        keys.append(interfaces.where("reverse is not null").select("asn", "interface", F.concat(F.lit("r"), bands).alias("k")))
    edges = None
    for k in keys:
        centre = k.groupBy("asn", "k").agg(F.min("interface").alias("a"))
        e = k.join(centre, ["asn", "k"]).select("a", F.col("interface").alias("b")).where("a <> b")
        edges = e if edges is None else edges.unionByName(e)
    if "alias" in use and aliases is not None:
        one = interfaces.select(F.col("interface").alias("a"), F.col("asn").alias("x"))
        two = interfaces.select(F.col("interface").alias("b"), F.col("asn").alias("y"))
        e = aliases.join(one, "a").join(two, "b").where("x = y").select("a", "b")
        edges = e if edges is None else edges.unionByName(e)
    if edges is None:
        return interfaces.select("interface", "asn", F.col("interface").alias("cluster"))
    comp = connected_components(edges.distinct())
    return interfaces.select("interface", "asn").join(comp.select(F.col("node").alias("interface"), "component"), "interface", "left").select("interface", "asn", F.coalesce("component", "interface").alias("cluster"))
