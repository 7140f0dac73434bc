"""Traceroute views of the order tables: each order a trace, each line item a hop.

hops: trace_id, pos, src, day, cluster, asn, rtt_step, loss, plane, dst, prefix. In the supplier
view a hop's cluster is its supplier and its AS the supplier's nation; in the part view the
cluster is the part and the AS the rank of its (brand, type).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.sources.tables import table

#: A total order of the hops of a trace; l_linenumber alone has ties.
HOP_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity")


def _hops(spark: SparkSession, sf_dir: str, mapped: DataFrame, key: str) -> DataFrame:
    items = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_extendedprice", "l_shipdate")
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    # the trace header joins on the key that the windows need, so hops are shuffled once
    rows = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(mapped, F.col(key) == F.col("m_cluster"))
    w = W.partitionBy("l_orderkey").orderBy(*HOP_ORDER)
    last = W.partitionBy("l_orderkey").orderBy(*HOP_ORDER).rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return rows.select(
        F.col("l_orderkey").alias("trace_id"), F.row_number().over(w).alias("pos"), F.col("o_custkey").alias("src"), F.to_date("o_orderdate").alias("day"),
        F.col(key).alias("cluster"), F.col("m_asn").alias("asn"), F.col("l_quantity").alias("rtt_step"), F.col("l_discount").alias("loss"), F.col("l_extendedprice").alias("capacity"),
        F.when(F.col("o_custkey") % 2 == 1, "FROM_SRC").otherwise("TO_DST").alias("plane"),
        F.last(key).over(last).alias("dst"), (F.last("l_partkey").over(last) % 4).alias("prefix"),
    )


def supplier_hops(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hops(spark, sf_dir, table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("m_cluster"), F.col("s_nationkey").alias("m_asn")), "l_suppkey")


def part_asns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(p_partkey, asn, p_size): AS ids are dense ranks of (brand, type), at most a few hundred kinds."""
    parts = table(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type", "p_size")
    kinds = parts.select("p_brand", "p_type").distinct().withColumn("asn", F.row_number().over(W.orderBy("p_brand", "p_type")) - 1)
    return parts.join(F.broadcast(kinds), ["p_brand", "p_type"]).select("p_partkey", "asn", "p_size")


def part_hops(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hops(spark, sf_dir, part_asns(spark, sf_dir).select(F.col("p_partkey").alias("m_cluster"), F.col("asn").alias("m_asn")), "l_partkey")


_ORDER = ", ".join(HOP_ORDER)
#: The same supplier view in SQL, as the head of a WITH clause.
HOPS_SQL = f"""hops AS (SELECT l_orderkey AS trace_id, CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY {_ORDER}) AS INT) AS pos, o_custkey AS src,
 CAST(o_orderdate AS DATE) AS day, l_suppkey AS cluster, s_nationkey AS asn, l_quantity AS rtt_step, l_discount AS loss, l_extendedprice AS capacity,
 CASE WHEN o_custkey % 2 = 1 THEN 'FROM_SRC' ELSE 'TO_DST' END AS plane,
 last_value(l_suppkey) OVER (PARTITION BY l_orderkey ORDER BY {_ORDER} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS dst,
 last_value(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY {_ORDER} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) % 4 AS prefix
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey)"""
#: AS-level hops: consecutive hops of one AS count once.
AS_SQL = """marked AS (SELECT *, lag(asn) OVER (PARTITION BY trace_id ORDER BY pos) AS prev_asn FROM hops),
ashops AS (SELECT trace_id, row_number() OVER (PARTITION BY trace_id ORDER BY pos) AS apos, asn, src, day, plane, dst, prefix FROM marked WHERE prev_asn IS DISTINCT FROM asn)"""
