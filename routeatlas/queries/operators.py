"""The surrounding operators: joins, aggregates, windows, functions, sources and sinks around the traces."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from routeatlas.functions.lineage import shared_folder, written
from routeatlas.operators import links as L
from routeatlas.operators import store
from routeatlas.queries.builders import A, H, STEPS, P, _as_hops, annotated_links
from routeatlas.queries.registry import query
from routeatlas.sources import formats, planted
from routeatlas.sources.tables import table
from routeatlas.sources.views import part_hops, supplier_hops
from routeatlas.streaming.probes import probes


def _events(spark, d):
    return probes(table(spark, d, "events", "event_id", "ts", "user_id", "event_type", "value"))


_E = "e AS (SELECT event_id, user_id % 10 AS path, ts, event_type = 'error' AS lost, value AS rtt_ms FROM events)"

# ---- joins --------------------------------------------------------------------------------------


@query("op_asof_loss", f"WITH {_E}, l AS (SELECT path, ts, event_id FROM e WHERE lost) SELECT e.event_id, l.event_id AS last_lost FROM e ASOF LEFT JOIN (SELECT path, ts, max(event_id) AS event_id FROM l GROUP BY path, ts) l ON e.path = l.path AND e.ts > l.ts")
def op_asof_loss(spark, d):
    """The latest loss on a path before each probe: one ordered window, no range join."""
    e = _events(spark, d)
    w = W.partitionBy("path").orderBy("ts").rangeBetween(W.unboundedPreceding, -1)
    micros = e.withColumn("ts", F.unix_micros("ts"))
    return micros.select("event_id", F.max(F.when(F.col("lost"), F.struct("ts", "event_id"))).over(w)["event_id"].alias("last_lost"))


@query("op_interval_probes", f"WITH {_E} SELECT a.event_id, count(b.event_id) AS soon FROM (SELECT * FROM e WHERE lost) a LEFT JOIN e b ON a.path = b.path AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTE GROUP BY a.event_id")
def op_interval_probes(spark, d):
    """Probes within an hour after each loss: an equi-join on hour buckets and the next one, then the exact bound."""
    e = _events(spark, d).withColumn("t", F.unix_micros("ts")).withColumn("b", F.floor(F.col("t") / 3_600_000_000))
    a = e.where("lost").select("event_id", "path", F.col("t").alias("ta"), F.explode(F.array(F.col("b"), F.col("b") + 1)).alias("b"))
    b = e.select("path", "b", F.col("t").alias("tb"), F.col("event_id").alias("other"))
    met = a.join(b, ["path", "b"]).where("tb > ta and tb <= ta + 3600000000").groupBy("event_id").agg(F.count(F.lit(1)).alias("n"))
    return e.where("lost").select("event_id").join(met, "event_id", "left").select("event_id", F.coalesce("n", F.lit(0)).cast("long").alias("soon"))


@query("op_broadcast_join", f"{H} SELECT n_name, count(*) AS hops FROM hops JOIN nation ON asn = n_nationkey GROUP BY n_name")
def op_broadcast_join(spark, d):
    n = table(spark, d, "nation", "n_nationkey", "n_name")
    return supplier_hops(spark, d).groupBy("asn").agg(F.count(F.lit(1)).alias("hops")).join(F.broadcast(n), F.col("asn") == F.col("n_nationkey")).select("n_name", "hops")


@query("op_hash_join", f"{H}, {STEPS} SELECT a.u, a.v, count(*) AS onward FROM (SELECT DISTINCT u, v FROM st) a JOIN (SELECT DISTINCT u, v FROM st) b ON a.v = b.u GROUP BY a.u, a.v")
def op_hash_join(spark, d):
    ln = L.extract(supplier_hops(spark, d)).select("u", "v")
    on = ln.select(F.col("u").alias("v"), F.col("v").alias("w")).groupBy("v").agg(F.count(F.lit(1)).alias("onward"))
    return ln.hint("shuffle_hash").join(on, "v").select("u", "v", "onward")


@query("op_merge_join", "SELECT o_orderkey, count(*) AS hops FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def op_merge_join(spark, d):
    o, l = table(spark, d, "orders", "o_orderkey"), table(spark, d, "lineitem", "l_orderkey")
    n = l.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("hops"))
    return o.hint("merge").join(n, F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "hops")


@query("op_full_outer", "WITH a AS (SELECT l_suppkey AS c, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 45 GROUP BY 1), b AS (SELECT l_suppkey AS c, count(*) AS n FROM lineitem WHERE l_returnflag = 'A' AND l_quantity > 45 GROUP BY 1) SELECT coalesce(a.c, b.c) AS cluster, a.n AS day1, b.n AS day2 FROM a FULL JOIN b ON a.c = b.c")
def op_full_outer(spark, d):
    l = table(spark, d, "lineitem", "l_suppkey", "l_returnflag", "l_quantity").where("l_quantity > 45")
    side = lambda f, n: l.where(F.col("l_returnflag") == f).groupBy(F.col("l_suppkey").alias("cluster")).agg(F.count(F.lit(1)).alias(n))
    return side("R", "day1").join(side("A", "day2"), "cluster", "full_outer").select("cluster", "day1", "day2")


@query("op_semi", f"{H} SELECT DISTINCT cluster FROM hops h WHERE EXISTS (SELECT 1 FROM hops g WHERE g.dst = h.cluster AND g.plane = 'FROM_SRC')")
def op_semi(spark, d):
    h = supplier_hops(spark, d)
    return h.select("cluster").distinct().join(h.where("plane = 'FROM_SRC'").select(F.col("dst").alias("cluster")).distinct(), "cluster", "left_semi")


@query("op_anti", f"{H}, {STEPS} SELECT DISTINCT u, v FROM st a WHERE plane = 'FROM_SRC' AND NOT EXISTS (SELECT 1 FROM st b WHERE b.plane = 'TO_DST' AND a.u = b.u AND a.v = b.v)")
def op_anti(spark, d):
    s = L.steps(supplier_hops(spark, d))
    return s.where("plane = 'FROM_SRC'").select("u", "v").distinct().join(s.where("plane = 'TO_DST'").select("u", "v").distinct(), ["u", "v"], "left_anti")


@query("op_nullsafe", "WITH a AS (SELECT c_custkey AS k, nullif(c_nationkey, 3) AS n FROM customer), b AS (SELECT n_nationkey AS m, nullif(n_nationkey, 3) AS n FROM nation) SELECT k, m FROM a JOIN b ON a.n IS NOT DISTINCT FROM b.n")
def op_nullsafe(spark, d):
    a = table(spark, d, "customer").select(F.col("c_custkey").alias("k"), F.nullif("c_nationkey", F.lit(3)).alias("n"))
    b = table(spark, d, "nation").select(F.col("n_nationkey").alias("m"), F.nullif("n_nationkey", F.lit(3)).alias("x"))
    return a.join(F.broadcast(b), F.col("n").eqNullSafe(F.col("x"))).select("k", "m")


@query("op_cross_filtered", "SELECT s_suppkey AS relay, n_nationkey AS nation FROM supplier, nation WHERE s_nationkey <> n_nationkey AND (s_suppkey + n_nationkey) % 10 = 0")
def op_cross_filtered(spark, d):
    s, n = table(spark, d, "supplier", "s_suppkey", "s_nationkey"), table(spark, d, "nation", "n_nationkey")
    return s.crossJoin(F.broadcast(n)).where("s_nationkey <> n_nationkey and (s_suppkey + n_nationkey) % 10 = 0").select(F.col("s_suppkey").alias("relay"), F.col("n_nationkey").alias("nation"))


@query("op_self_join", f"{P}, nb AS (SELECT a, b FROM adj UNION SELECT b, a FROM adj) SELECT x.a, y.b, count(*) AS ways FROM nb x JOIN nb y ON x.b = y.a WHERE x.a < y.b GROUP BY x.a, y.b")
def op_self_join(spark, d):
    adj = planted.adjacencies(spark, d).select("a", "b")
    nb = written(adj.unionByName(adj.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    return nb.join(nb.select(F.col("a").alias("b"), F.col("b").alias("c")), "b").where("a < c").groupBy("a", F.col("c").alias("b")).agg(F.count(F.lit(1)).alias("ways")).select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"), "ways")


@query("op_lateral", "SELECT n_nationkey, x.s_suppkey FROM nation, LATERAL (SELECT s_suppkey FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2) x")
def op_lateral(spark, d):
    for t in ("nation", "supplier"):
        table(spark, d, t).createOrReplaceTempView(f"ra_{t}")
    return spark.sql("SELECT n_nationkey, x.s_suppkey FROM ra_nation, LATERAL (SELECT s_suppkey FROM ra_supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2) x")


# ---- aggregates ---------------------------------------------------------------------------------


@query("op_count_distinct", f"{H} SELECT asn, count(DISTINCT cluster) AS clusters, count(DISTINCT trace_id) AS traces FROM hops GROUP BY asn")
def op_count_distinct(spark, d):
    return supplier_hops(spark, d).groupBy("asn").agg(F.count_distinct("cluster").alias("clusters"), F.count_distinct("trace_id").alias("traces"))


@query("op_sketch_distinct")
def op_sketch_distinct(spark, d):
    """Distinct links by mergeable sketches per day and their union, beside the exact count."""
    s = L.steps(supplier_hops(spark, d).withColumn("y", F.year("day")), "y").select("y", F.concat_ws("-", "u", "v").alias("k"))
    per = s.groupBy("y").agg(F.hll_sketch_agg("k", 12).alias("h"), F.approx_count_distinct("k").alias("approx"))
    exact = s.agg(F.count_distinct("k").alias("exact"))
    return per.agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("union_estimate"), F.sum("approx").alias("sum_of_years")).crossJoin(exact)


@query("op_percentiles", f"WITH {_E} SELECT path, round(quantile_cont(rtt_ms, 0.5), 6) AS p50, round(quantile_cont(rtt_ms, 0.9), 6) AS p90, round(median(rtt_ms), 6) AS med FROM e GROUP BY path")
def op_percentiles(spark, d):
    p = lambda q: F.round(F.percentile("rtt_ms", F.lit(q)), 6)
    return _events(spark, d).groupBy("path").agg(p(0.5).alias("p50"), p(0.9).alias("p90"), F.round(F.median("rtt_ms"), 6).alias("med"))


@query("op_argmin", "SELECT l_suppkey AS client, arg_min(l_partkey, l_quantity * 1000000 + l_partkey) AS replica FROM lineitem GROUP BY 1")
def op_argmin(spark, d):
    l = table(spark, d, "lineitem", "l_suppkey", "l_partkey", "l_quantity")
    return l.groupBy(F.col("l_suppkey").alias("client")).agg(F.min_by("l_partkey", F.col("l_quantity") * 1000000 + F.col("l_partkey")).alias("replica"))


@query("op_mode", "WITH n AS (SELECT l_suppkey, l_partkey % 5 AS next, count(*) AS n FROM lineitem GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, next) AS r FROM n) SELECT l_suppkey AS cluster, n AS most FROM r WHERE r = 1")
def op_mode(spark, d):
    l = table(spark, d, "lineitem", "l_suppkey", "l_partkey").withColumn("next", F.col("l_partkey") % 5)
    m = l.groupBy("l_suppkey").agg(F.mode("next").alias("next"))
    return l.join(m, ["l_suppkey", "next"]).groupBy(F.col("l_suppkey").alias("cluster")).agg(F.count(F.lit(1)).alias("most"))


@query("op_bool_aggs", f"WITH {_E} SELECT path, bool_or(lost) AS any_lost, bool_and(lost) AS all_lost, count(*) FILTER (WHERE lost) AS n_lost FROM e GROUP BY path")
def op_bool_aggs(spark, d):
    return _events(spark, d).groupBy("path").agg(F.bool_or("lost").alias("any_lost"), F.bool_and("lost").alias("all_lost"), F.count_if("lost").alias("n_lost"))


@query("op_collect", f"{A} SELECT dst, string_agg(CAST(asn AS VARCHAR), ',' ORDER BY asn) AS ases FROM (SELECT DISTINCT dst, asn FROM ashops) GROUP BY dst")
def op_collect(spark, d):
    return _as_hops(spark, d).groupBy("dst").agg(F.array_join(F.array_sort(F.collect_set("asn")).cast("array<string>"), ",").alias("ases"))


@query("op_log_product", "SELECT l_orderkey, round(1 - exp(sum(ln(1 - l_discount))) + 1e-9, 6) AS loss FROM lineitem GROUP BY l_orderkey")
def op_log_product(spark, d):
    from routeatlas.functions.models import composed_loss

    return table(spark, d, "lineitem", "l_orderkey", "l_discount").groupBy("l_orderkey").agg(F.round(composed_loss(F.col("l_discount")) + 1e-9, 6).alias("loss"))


@query("op_cube_accuracy", "SELECT l_returnflag AS preset, l_linestatus AS hops, count(*) AS n, round(avg(l_discount) + 1e-9, 6) AS loss FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def op_cube(spark, d):
    return table(spark, d, "lineitem", "l_returnflag", "l_linestatus", "l_discount").cube(F.col("l_returnflag").alias("preset"), F.col("l_linestatus").alias("hops")).agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("l_discount") + 1e-9, 6).alias("loss"))


@query("op_rollup_region", "SELECT n_regionkey AS region, n_nationkey AS nation, count(*) AS hosts FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)")
def op_rollup(spark, d):
    n = table(spark, d, "nation", "n_nationkey", "n_regionkey")
    c = table(spark, d, "customer", "c_nationkey").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.rollup(F.col("n_regionkey").alias("region"), F.col("n_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("hosts"))


@query("op_grouping_sets", "SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS gid, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def op_grouping_sets(spark, d):
    table(spark, d, "lineitem", "l_returnflag", "l_linestatus").createOrReplaceTempView("ra_lineitem")
    return spark.sql("SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus) AS gid, count(*) AS n FROM ra_lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


@query("op_pivot", "SELECT l_suppkey % 10 AS path, count(*) FILTER (WHERE l_returnflag = 'A') AS A, count(*) FILTER (WHERE l_returnflag = 'N') AS N, count(*) FILTER (WHERE l_returnflag = 'R') AS R FROM lineitem GROUP BY 1")
def op_pivot(spark, d):
    l = table(spark, d, "lineitem", "l_suppkey", "l_returnflag")
    return l.groupBy((F.col("l_suppkey") % 10).alias("path")).pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_unpivot", "SELECT c_nationkey AS path, 'n' AS what, CAST(count(*) AS DOUBLE) AS value FROM customer GROUP BY 1 UNION ALL SELECT c_nationkey, 'top', max(c_acctbal) FROM customer GROUP BY 1")
def op_unpivot(spark, d):
    g = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("path")).agg(F.count(F.lit(1)).cast("double").alias("n"), F.max("c_acctbal").alias("top"))
    return g.unpivot("path", ["n", "top"], "what", "value")


@query("op_moments", "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1")
def op_moments(spark, d):
    return table(spark, d, "lineitem", "l_returnflag", "l_quantity", "l_extendedprice").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


# ---- windows, sorting, sets ---------------------------------------------------------------------


@query("op_running_latency", f"{H} SELECT trace_id, pos, round(sum(rtt_step) OVER (PARTITION BY trace_id ORDER BY pos ROWS UNBOUNDED PRECEDING), 6) AS ms FROM hops")
def op_running(spark, d):
    w = W.partitionBy("trace_id").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    return supplier_hops(spark, d).select("trace_id", "pos", F.round(F.sum("rtt_step").over(w), 6).alias("ms"))


@query("op_range_frame", f"WITH {_E}, x AS (SELECT *, epoch_us(ts) AS t FROM e) SELECT event_id, count(*) OVER (PARTITION BY path ORDER BY t RANGE BETWEEN 21600000000 PRECEDING AND CURRENT ROW) AS recent FROM x")
def op_range_frame(spark, d):
    w = W.partitionBy("path").orderBy("t").rangeBetween(-21_600_000_000, 0)
    return _events(spark, d).withColumn("t", F.unix_micros("ts")).select("event_id", F.count(F.lit(1)).over(w).alias("recent"))


@query("op_ranks", "SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, CAST(ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS INT) AS q, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal)")
def op_ranks(spark, d):
    w, u = W.partitionBy("c_nationkey").orderBy("c_acctbal"), W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return table(spark, d, "customer").select("c_custkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(u).alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("op_fill_forward", f"WITH {_E} SELECT event_id, last_value(CASE WHEN NOT lost THEN rtt_ms END IGNORE NULLS) OVER w AS seen, nth_value(event_id, 2) OVER (PARTITION BY path ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM e WINDOW w AS (PARTITION BY path ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)")
def op_fill_forward(spark, d):
    w = W.partitionBy("path").orderBy("ts", "event_id")
    return _events(spark, d).select("event_id", F.last(F.when(~F.col("lost"), F.col("rtt_ms")), ignorenulls=True).over(w.rowsBetween(W.unboundedPreceding, 0)).alias("seen"), F.nth_value("event_id", 2).over(w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second"))


@query("op_topk", "SELECT l_orderkey, l_partkey, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_partkey LIMIT 10")
def op_topk(spark, d):
    return table(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_extendedprice").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_partkey").limit(10)


@query("op_group_topk", "SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def op_group_topk(spark, d):
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, d, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "c_custkey")


@query("op_except_all", "SELECT l_suppkey AS c FROM lineitem WHERE l_returnflag = 'A' EXCEPT ALL SELECT l_suppkey FROM lineitem WHERE l_returnflag = 'R'")
def op_except(spark, d):
    l = table(spark, d, "lineitem", "l_suppkey", "l_returnflag")
    return l.where("l_returnflag = 'A'").select(F.col("l_suppkey").alias("c")).exceptAll(l.where("l_returnflag = 'R'").select("l_suppkey"))


@query("op_intersect", "SELECT l_suppkey AS c, l_partkey % 7 AS k FROM lineitem WHERE l_returnflag = 'A' INTERSECT SELECT l_suppkey, l_partkey % 7 FROM lineitem WHERE l_returnflag = 'R'")
def op_intersect(spark, d):
    l = table(spark, d, "lineitem", "l_suppkey", "l_partkey", "l_returnflag").select("l_returnflag", F.col("l_suppkey").alias("c"), (F.col("l_partkey") % 7).alias("k"))
    return l.where("l_returnflag = 'A'").drop("l_returnflag").intersect(l.where("l_returnflag = 'R'").drop("l_returnflag"))


@query("op_union_missing", "SELECT s_suppkey AS host, 'server' AS kind, s_nationkey AS nation, NULL::VARCHAR AS segment FROM supplier UNION ALL SELECT c_custkey, 'client', c_nationkey, c_mktsegment FROM customer")
def op_union(spark, d):
    s = table(spark, d, "supplier").select(F.col("s_suppkey").alias("host"), F.lit("server").alias("kind"), F.col("s_nationkey").alias("nation"))
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("host"), F.lit("client").alias("kind"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
    return s.unionByName(c, allowMissingColumns=True)


# ---- functions ----------------------------------------------------------------------------------


@query("op_url_host", r"SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) AS host, split_part(url, '://', 1) AS scheme, regexp_extract(url, '[?&]page=([0-9]+)', 1) AS page FROM pages")
def op_url_host(spark, d):
    return table(spark, d, "pages", "page_id", "url").select("page_id", F.lower(F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)).alias("host"), F.substring_index("url", "://", 1).alias("scheme"), F.regexp_extract("url", r"[?&]page=([0-9]+)", 1).alias("page"))


@query("op_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json(spark, d):
    return table(spark, d, "events", "event_id", "props").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("op_dates", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS VARCHAR)[1:10] AS month, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(o_orderdate AS DATE) + 30 AS VARCHAR)[1:10] AS next_issue FROM orders")
def op_dates(spark, d):
    return table(spark, d, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.date_format(F.date_trunc("month", F.col("o_orderdate").cast("timestamp")), "yyyy-MM-dd").alias("month"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_add(F.to_date("o_orderdate"), 30).cast("string").alias("next_issue"))


_ARR = f"{H}, t AS (SELECT trace_id, list(cluster ORDER BY pos) AS c FROM hops GROUP BY trace_id)"


@query("op_arrays", f"{_ARR} SELECT trace_id, len(c) AS n, len(list_distinct(c)) AS kinds, c[1] AS first, c[-1] AS last, len(list_intersect(c, [1, 2, 3, 4, 5])) AS near, list_contains(c, 7) AS via7 FROM t")
def op_arrays(spark, d):
    t = supplier_hops(spark, d).groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster"))).alias("h")).select("trace_id", F.col("h.cluster").alias("c"))
    near = F.array(*[F.lit(i).cast("long") for i in range(1, 6)])
    return t.select("trace_id", F.size("c").cast("long").alias("n"), F.size(F.array_distinct("c")).cast("long").alias("kinds"), F.element_at("c", 1).alias("first"), F.element_at("c", -1).alias("last"), F.size(F.array_intersect("c", near)).cast("long").alias("near"), F.array_contains("c", F.lit(7).cast("long")).alias("via7"))


@query("op_hof", f"{H}, t AS (SELECT trace_id, list(rtt_step ORDER BY pos) AS r FROM hops GROUP BY trace_id) SELECT trace_id, round(list_sum(list_transform(r, lambda x: x / 2)), 6) AS half, len(list_filter(r, lambda x: x > 25)) AS slow, list_bool_or(list_transform(r, lambda x: x > 49)) AS any_slow FROM t")
def op_hof(spark, d):
    t = supplier_hops(spark, d).groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "rtt_step"))).alias("h")).select("trace_id", F.col("h.rtt_step").alias("r"))
    return t.select("trace_id", F.round(F.aggregate(F.transform("r", lambda x: x / 2), F.lit(0.0), lambda a, x: a + x), 6).alias("half"), F.size(F.filter("r", lambda x: x > 25)).cast("long").alias("slow"), F.exists("r", lambda x: x > 49).alias("any_slow"))


@query("op_generators", f"{_ARR} SELECT trace_id, pos, cluster FROM (SELECT trace_id, generate_subscripts(c, 1) - 1 AS pos, unnest(c) AS cluster FROM t)")
def op_generators(spark, d):
    t = supplier_hops(spark, d).groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster"))).alias("h"))
    return t.select("trace_id", F.posexplode("h.cluster").alias("pos", "cluster")).withColumn("pos", F.col("pos").cast("long"))


@query("op_map", "SELECT n_regionkey, string_agg(CAST(n_nationkey AS VARCHAR), ',' ORDER BY n_nationkey) AS keys, count(*) AS n FROM nation GROUP BY n_regionkey")
def op_map(spark, d):
    m = table(spark, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m"))
    return m.select("n_regionkey", F.array_join(F.array_sort(F.map_keys("m")).cast("array<string>"), ",").alias("keys"), F.size("m").cast("long").alias("n"))


@query("op_conditional", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'down' WHEN c_acctbal < 5000 THEN 'slow' ELSE 'fast' END AS state, coalesce(nullif(c_nationkey, 0), -1) AS nation FROM customer")
def op_conditional(spark, d):
    return table(spark, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "down").when(F.col("c_acctbal") < 5000, "slow").otherwise("fast").alias("state"), F.coalesce(F.nullif("c_nationkey", F.lit(0)), F.lit(-1)).alias("nation"))


@query("op_part_view", "WITH kinds AS (SELECT p_brand, p_type, row_number() OVER (ORDER BY p_brand, p_type) - 1 AS asn FROM (SELECT DISTINCT p_brand, p_type FROM part)) SELECT CAST(asn AS INT) AS asn, count(*) AS hops FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN kinds USING (p_brand, p_type) GROUP BY asn")
def op_part_view(spark, d):
    """Hops by AS in the larger, sparser view whose clusters are parts."""
    return part_hops(spark, d).groupBy("asn").agg(F.count(F.lit(1)).alias("hops"))


# ---- sources and sinks, Python operators --------------------------------------------------------


def _out(spark, kind: str) -> str:
    return f"{shared_folder(spark).rstrip('/')}/out-{kind}-{uuid.uuid4().hex}"


_LINKS = f"{H}, {STEPS} SELECT u, v, min(as_u) AS as_u, min(as_v) AS as_v, count(*) AS support, round(avg(rtt_step), 6) AS latency_ms, round(avg(loss), 6) AS loss FROM st GROUP BY u, v"


@query("sink_formats", f"WITH x AS ({_LINKS}) SELECT f.kind, count(*) AS links, CAST(sum(support) AS BIGINT) AS support FROM x, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) f(kind) GROUP BY f.kind")
def sink_formats(spark, d):
    """The link atlas written as ORC, JSON, CSV and Parquet and read back."""
    at = written(annotated_links(spark, d))
    out = None
    for kind in ("csv", "json", "orc", "parquet"):
        path = _out(spark, kind)
        at.write.format(kind).save(path)
        one = spark.read.schema(at.schema).format(kind).load(path).agg(F.count(F.lit(1)).alias("links"), F.sum("support").alias("support")).select(F.lit(kind).alias("kind"), "links", "support")
        out = one if out is None else out.unionByName(one)
    return out


@query("sink_bucketed", f"WITH x AS ({_LINKS}) SELECT v, count(*) AS into_v FROM x GROUP BY v")
def sink_bucketed(spark, d):
    """The link atlas as a table bucketed by v: counting by v needs no shuffle."""
    name = f"ra_links_{uuid.uuid4().hex[:12]}"
    store.bucketed(annotated_links(spark, d), name)
    return spark.table(name).groupBy("v").agg(F.count(F.lit(1)).alias("into_v"))


@query("bundle_sizes")
def bundle_sizes(spark, d):
    """Compressed bytes of each dataset of a written atlas bundle, as on disk."""
    h = written(supplier_hops(spark, d))
    from routeatlas.operators import asgraph, prefix
    from routeatlas.operators.traces import as_hops

    ap = written(as_hops(h).select("trace_id", "apos", "asn", "prefix", "dst"))
    at = L.supplier_atlas(h)
    bundle = {"links": at.drop("loss"), "loss": at.where("loss > 0").select("u", "v", "loss"), "prefix_cluster": prefix.to_cluster(h), "degrees": asgraph.degrees(ap), "triples": asgraph.triples(ap), "preferences": asgraph.preferences(ap), "providers": asgraph.strict_providers(ap)}
    path = _out(spark, "bundle")
    store.write(bundle, path, "2024-01-01")
    return store.sizes(spark, path).drop("day")


@query("bundle_chunks")
def bundle_chunks(spark, d):
    """Content-named pieces of the written link atlas."""
    from routeatlas.operators.delta import chunks

    path = _out(spark, "chunks")
    annotated_links(spark, d).coalesce(1).sortWithinPartitions("u", "v").write.option("compression", "zstd").parquet(path)
    return chunks(spark, path).select("piece", "bytes", "sha256")


@query("source_json_traces", f"{H} SELECT trace_id, count(*) AS n FROM hops GROUP BY trace_id")
def source_json_traces(spark, d):
    path = _out(spark, "json")
    formats.write_json(supplier_hops(spark, d).withColumn("rtt", F.col("rtt_step")), path)
    return formats.read_json(spark, path).groupBy("trace_id").agg(F.count(F.lit(1)).alias("n"))


@query("source_text_traces", f"{H} SELECT trace_id, count(*) AS n, CAST(sum(cluster) AS BIGINT) AS clusters, round(sum(rtt_step), 3) AS ms FROM hops GROUP BY trace_id")
def source_text_traces(spark, d):
    """Traceroute text rendered from the hops and parsed again."""
    h = supplier_hops(spark, d).select("trace_id", "src", "dst", "pos", F.lit("r").alias("name"), "cluster", F.col("rtt_step").alias("rtt"))
    return formats.explode_text(formats.render(h)).groupBy("trace_id").agg(F.count(F.lit(1)).alias("n"), F.sum("cluster").alias("clusters"), F.round(F.sum("rtt"), 3).alias("ms"))


@query("udaf_grouped", "SELECT n_regionkey, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_regionkey")
def udaf_grouped(spark, d):
    """A grouped-map Python operator over pre-aggregated rows."""
    n = table(spark, d, "nation", "n_nationkey", "n_regionkey")
    g = table(spark, d, "customer", "c_nationkey").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))

    def total(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"n_regionkey": [pdf["n_regionkey"].iloc[0]], "customers": [int(pdf["n"].sum())]})

    return g.groupBy("n_regionkey").applyInPandas(total, "n_regionkey int, customers bigint")
