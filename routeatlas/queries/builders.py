"""Queries of the atlas builders on the supplier traces and on the planted topology."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql import Window as W

from routeatlas.functions.lineage import written
from routeatlas.metrics import paths as M
from routeatlas.metrics import size
from routeatlas.operators import asgraph, delta, links, pops, prefix
from routeatlas.operators.traces import as_hops, as_paths, normalise, valid, wide
from routeatlas.queries.registry import query
from routeatlas.sources import planted
from routeatlas.sources.tables import table
from routeatlas.sources.views import AS_SQL, HOPS_SQL, supplier_hops

H = f"WITH {HOPS_SQL}"
A = f"WITH {HOPS_SQL}, {AS_SQL}"
P = f"WITH {planted.PLANTED_SQL}"
STEPS = "steps AS (SELECT trace_id, pos, src, plane, cluster AS u, asn AS as_u, lead(cluster) OVER w AS v, lead(asn) OVER w AS as_v, lead(rtt_step) OVER w AS rtt_step, lead(loss) OVER w AS loss FROM hops WINDOW w AS (PARTITION BY trace_id ORDER BY pos)), st AS (SELECT * FROM steps WHERE v IS NOT NULL AND u <> v)"
ADJ = "pr AS (SELECT DISTINCT asn AS a, nx AS b FROM (SELECT asn, lead(asn) OVER (PARTITION BY trace_id ORDER BY apos) AS nx FROM ashops) WHERE nx IS NOT NULL AND asn <> nx), adjacency AS (SELECT a, b FROM pr UNION SELECT b, a FROM pr)"


@query("hop_order", f"{H}, x AS (SELECT *, lag(cluster) OVER (PARTITION BY trace_id ORDER BY pos) AS before FROM hops) SELECT trace_id, CAST(row_number() OVER (PARTITION BY trace_id ORDER BY pos) AS BIGINT) AS pos, cluster, asn FROM x WHERE before IS DISTINCT FROM cluster")
def hop_order(spark, d):
    return normalise(supplier_hops(spark, d)).select("trace_id", F.col("pos").cast("long").alias("pos"), "cluster", "asn")


@query("valid_traces", f"{A} SELECT trace_id, count(*) AS as_hops FROM ashops GROUP BY trace_id HAVING count(*) = count(DISTINCT asn)")
def valid_traces(spark, d):
    return as_hops(valid(supplier_hops(spark, d))).groupBy("trace_id").agg(F.count(F.lit(1)).alias("as_hops"))


@query("as_paths", f"{A} SELECT trace_id, string_agg(CAST(asn AS VARCHAR), '-' ORDER BY apos) AS as_path FROM ashops GROUP BY trace_id")
def as_path_texts(spark, d):
    return as_paths(supplier_hops(spark, d)).select("trace_id", F.array_join(F.col("as_path").cast("array<string>"), "-").alias("as_path"))


PREFIXES = "pf AS (SELECT CAST(r_regionkey AS BIGINT) * 67108864 AS base, 6 AS len, r_regionkey AS asn FROM region UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 8388608, 9, 100 + n_nationkey FROM nation UNION ALL SELECT DISTINCT CAST(c_nationkey AS BIGINT) * 8388608 + (c_custkey % 16) * 524288, 13, CAST(1000 + c_nationkey * 16 + c_custkey % 16 AS INT) FROM customer WHERE c_custkey % 16 < 5), ips AS (SELECT c_custkey, CAST(c_nationkey AS BIGINT) * 8388608 + c_custkey % 8388608 AS ip0, (c_custkey * 7919) % 8388608 AS off, c_nationkey FROM customer), q AS (SELECT DISTINCT CAST(c_nationkey AS BIGINT) * 8388608 + off AS ip FROM ips)"


def _prefixes(spark, d):
    region, nation, customer = (table(spark, d, t) for t in ("region", "nation", "customer"))
    base = region.select((F.col("r_regionkey").cast("long") * 67108864).alias("base"), F.lit(6).alias("len"), F.col("r_regionkey").alias("asn"))
    base = base.unionByName(nation.select((F.col("n_nationkey").cast("long") * 8388608).alias("base"), F.lit(9).alias("len"), (100 + F.col("n_nationkey")).alias("asn")))
    fine = customer.where("c_custkey % 16 < 5").select((F.col("c_nationkey").cast("long") * 8388608 + F.col("c_custkey") % 16 * 524288).alias("base"), F.lit(13).alias("len"), (1000 + F.col("c_nationkey") * 16 + F.col("c_custkey") % 16).cast("int").alias("asn"))
    return base.unionByName(fine.distinct())


def _addresses(spark, d):
    return table(spark, d, "customer").select((F.col("c_nationkey").cast("long") * 8388608 + F.col("c_custkey") * 7919 % 8388608).alias("ip")).distinct()


_LPM = f"WITH {PREFIXES}, m AS (SELECT ip, base, len, asn, row_number() OVER (PARTITION BY ip ORDER BY len DESC, asn DESC) AS r FROM q JOIN pf ON ip BETWEEN base AND base + (CAST(1 AS BIGINT) << (32 - len)) - 1) SELECT q.ip, base, len, asn FROM q LEFT JOIN m ON q.ip = m.ip AND r = 1"


@query("prefix_lookup", _LPM)
def prefix_lookup(spark, d):
    return prefix.longest_match(_addresses(spark, d), _prefixes(spark, d))


@query("prefix_lookup_theta", _LPM)
def prefix_lookup_theta(spark, d):
    return prefix.range_match(_addresses(spark, d), _prefixes(spark, d))


@query("ip_text", f"WITH {PREFIXES} SELECT ip, CAST(ip >> 24 AS VARCHAR) || '.' || CAST((ip >> 16) % 256 AS VARCHAR) || '.' || CAST((ip >> 8) % 256 AS VARCHAR) || '.' || CAST(ip % 256 AS VARCHAR) AS dotted, ip AS back FROM q")
def ip_text(spark, d):
    t = _addresses(spark, d).withColumn("dotted", prefix.ip_text(F.col("ip")))
    return t.withColumn("back", prefix.ip_number(F.col("dotted")))


@query("prefix_cluster", f"{H}, e AS (SELECT trace_id, max(dst) AS dst, max(prefix) AS prefix, arg_max(cluster, pos) AS cluster FROM hops GROUP BY trace_id), n AS (SELECT dst, prefix, cluster, count(*) AS n FROM e GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY dst, prefix ORDER BY n DESC, cluster) AS r FROM n) SELECT dst, prefix, cluster, n FROM r WHERE r = 1")
def prefix_cluster(spark, d):
    return prefix.to_cluster(supplier_hops(spark, d))


@query("alias_components", "WITH RECURSIVE e AS (SELECT s_suppkey AS a, s_suppkey + 7 AS b FROM supplier WHERE s_suppkey % 5 < 2 AND s_suppkey + 7 <= (SELECT max(s_suppkey) FROM supplier)), b AS (SELECT a AS x, b AS y FROM e UNION SELECT b, a FROM e), r(x, y) AS (SELECT x, x FROM b UNION SELECT r.x, b.y FROM r JOIN b ON r.y = b.x), c AS (SELECT x, min(y) AS router FROM r GROUP BY x), n AS (SELECT s_suppkey AS interface, coalesce(c.router, s_suppkey) AS router, s_nationkey AS asn FROM supplier LEFT JOIN c ON s_suppkey = c.x), v AS (SELECT router, asn, count(*) AS n FROM n GROUP BY ALL), m AS (SELECT router, asn, row_number() OVER (PARTITION BY router ORDER BY n DESC, asn) AS r FROM v) SELECT interface, router, m.asn FROM n JOIN m USING (router) WHERE r = 1")
def alias_components(spark, d):
    s = table(spark, d, "supplier", "s_suppkey", "s_nationkey")
    top = s.agg(F.max("s_suppkey").alias("top"))
    pairs = s.where("s_suppkey % 5 < 2").select(F.col("s_suppkey").alias("a"), (F.col("s_suppkey") + 7).alias("b")).crossJoin(F.broadcast(top)).where("b <= top").drop("top")
    return pops.merge_aliases(pairs, s.select(F.col("s_suppkey").alias("interface"), F.col("s_nationkey").alias("asn")))


@query("pop_clusters_pages", r"WITH i AS (SELECT page_id, regexp_extract(url, '([a-z]+\.example\.[a-z]+)', 1) AS site, regexp_extract(url, 'example\.[a-z]+/([a-z]+)', 1) AS loc FROM pages) SELECT page_id AS interface, site, min(page_id) OVER (PARTITION BY site, loc) AS cluster FROM i")
def pop_clusters_pages(spark, d):
    p = table(spark, d, "pages", "page_id", "url")
    i = p.select(F.col("page_id").alias("interface"), F.regexp_extract("url", r"([a-z]+\.example\.[a-z]+)", 1).alias("asn"), F.regexp_extract("url", r"example\.[a-z]+/([a-z]+)", 1).alias("location"), F.lit(None).cast("array<int>").alias("reverse"))
    return pops.cluster(i, use=("name",)).select("interface", F.col("asn").alias("site"), "cluster")


@query("probe_plan", "WITH c AS (SELECT c_custkey AS client FROM customer), p AS (SELECT prefix, row_number() OVER (ORDER BY (prefix * 2654435761 + (7 + 3) * 40503) % 4294967296, prefix) - 1 AS r, count(*) OVER () AS total FROM (SELECT p_partkey AS prefix FROM part)), g AS (SELECT client, i.range AS i FROM c, range(100) i) SELECT client, prefix, 3 AS day FROM g JOIN p ON p.r = ((client * 2654435761 + (7 * 31 + 3) * 40503) % 4294967296 + i) % total WHERE i < total")
def probe_plan(spark, d):
    return prefix.random_targets(table(spark, d, "customer").select(F.col("c_custkey").alias("client")), table(spark, d, "part").select(F.col("p_partkey").alias("prefix")), 100, 7, 3)


_FRONT = f"{H}, {STEPS}, o AS (SELECT u, v, src AS observer, min(pos) AS distance FROM st GROUP BY u, v, src), m AS (SELECT *, (observer * 2654435761 + u * 40503 + v * 97) % 4294967296 AS mix FROM o), p1 AS (SELECT *, row_number() OVER (PARTITION BY u, v ORDER BY distance, mix, observer) AS r FROM m), l AS (SELECT observer, CAST(floor(log2(count(*))) AS INT) AS bucket FROM p1 WHERE r <= 2 GROUP BY observer), p2 AS (SELECT m.*, row_number() OVER (PARTITION BY u, v ORDER BY coalesce(bucket, 0), distance, mix, m.observer) AS rank FROM m LEFT JOIN l USING (observer)) SELECT u, v, observer, rank FROM p2 WHERE rank <= 2"


@query("frontier_assignment", _FRONT)
def frontier_assignment(spark, d):
    obs = links.steps(supplier_hops(spark, d)).select("u", "v", F.col("src").alias("observer"), F.col("pos").alias("distance"))
    return links.frontier(obs, 2, 2).select("u", "v", "observer", F.col("rank").cast("long").alias("rank"))


@query("links", f"{H}, {STEPS} SELECT u, v, count(*) AS support FROM st GROUP BY u, v")
def link_table(spark, d):
    return links.extract(supplier_hops(spark, d)).select("u", "v", "support")


@query("links_array_layout", f"{H}, {STEPS} SELECT u, v, count(*) AS support FROM st GROUP BY u, v")
def links_array_layout(spark, d):
    return links.from_arrays(wide(supplier_hops(spark, d)))


@query("links_by_plane", f"{H}, {STEPS} SELECT plane, CASE WHEN plane = 'FROM_SRC' THEN src END AS owner, u, v, count(*) AS support FROM st GROUP BY ALL")
def links_by_plane(spark, d):
    return links.by_plane(supplier_hops(spark, d), "own")


@query("link_loss", f"{H}, {STEPS}, p AS (SELECT u, v, src % 3 AS observer, avg(CASE WHEN loss > 0.05 THEN 1.0 ELSE 0.0 END) AS p, count(*) AS n FROM st GROUP BY ALL) SELECT u, v, round(median(p), 6) AS loss, CAST(sum(n) AS BIGINT) AS probes, sum(n) < 3 AS few FROM p GROUP BY u, v")
def link_loss(spark, d):
    probes = links.steps(supplier_hops(spark, d), "loss").select("u", "v", (F.col("src") % 3).alias("observer"), (F.col("loss") > 0.05).alias("lost"))
    return links.loss(probes, least=3).withColumn("loss", F.round("loss", 6))


@query("link_latency_diff", f"{H}, r AS (SELECT *, sum(rtt_step) OVER (PARTITION BY trace_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS rtt FROM hops), x AS (SELECT cluster AS u, lead(cluster) OVER w AS v, rtt AS r0, lead(rtt) OVER w AS r1 FROM r WINDOW w AS (PARTITION BY trace_id ORDER BY pos)) SELECT u, v, round(median(greatest((r1 - r0) / 2, 0.0)), 6) AS latency_ms, count(*) AS n FROM x WHERE v IS NOT NULL AND u <> v GROUP BY u, v")
def link_latency_diff(spark, d):
    w = W.partitionBy("trace_id").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    hops = supplier_hops(spark, d).withColumn("rtt", F.sum("rtt_step").over(w))
    return links.latency_by_difference(hops).withColumn("latency_ms", F.round("latency_ms", 6))


@query("annotated_links", f"{H}, {STEPS} SELECT u, v, min(as_u) AS as_u, min(as_v) AS as_v, count(*) AS support, round(avg(rtt_step), 6) AS latency_ms, round(avg(loss), 6) AS loss FROM st GROUP BY u, v")
def annotated_links(spark, d):
    return links.supplier_atlas(supplier_hops(spark, d))


def _as_hops(spark, d):
    return as_hops(supplier_hops(spark, d)).select("trace_id", "apos", "asn", "prefix", "dst")


@query("as_degree", f"{A}, {ADJ} SELECT a AS asn, count(*) AS degree FROM adjacency GROUP BY a")
def as_degree(spark, d):
    return asgraph.degrees(_as_hops(spark, d))


_REL = f"""{A}, {ADJ}, deg AS (SELECT a AS asn, count(*) AS degree FROM adjacency GROUP BY a), r AS (SELECT trace_id, apos, h.asn, degree, first_value(apos) OVER (PARTITION BY trace_id ORDER BY degree DESC, apos) AS top FROM ashops h JOIN deg USING (asn)),
e AS (SELECT apos, top, asn AS x, degree AS dx, lead(asn) OVER w AS y, lead(degree) OVER w AS dy FROM r WINDOW w AS (PARTITION BY trace_id ORDER BY apos)),
v AS (SELECT CASE WHEN apos < top THEN x ELSE y END AS cust, CASE WHEN apos < top THEN y ELSE x END AS prov, CASE WHEN apos < top THEN apos + 1 = top ELSE apos = top END AS at_crest, CASE WHEN apos < top THEN dx ELSE dy END AS dc, CASE WHEN apos < top THEN dy ELSE dx END AS dp FROM e WHERE y IS NOT NULL),
t AS (SELECT cust, prov, count(*) AS n, bool_and(at_crest) AS oc, min(dc) AS dc, min(dp) AS dp FROM v GROUP BY cust, prov),
b AS (SELECT t.*, coalesce(q.n, 0) AS nr, coalesce(q.oc, true) AS ocr FROM t LEFT JOIN t q ON t.cust = q.prov AND t.prov = q.cust),
k AS (SELECT prov AS a, cust AS b, CASE WHEN oc AND ocr AND greatest(dc, dp) / least(dc, dp) < 60 THEN 'peer' WHEN n > 1 AND nr > 1 THEN 'sibling' WHEN n > nr OR (n = nr AND dc < dp) OR (n = nr AND dc = dp AND cust < prov) THEN 'provider' END AS kind FROM b)
SELECT a, b, kind FROM k WHERE kind IS NOT NULL UNION SELECT b, a, CASE WHEN kind = 'provider' THEN 'customer' ELSE kind END FROM k WHERE kind IS NOT NULL"""


@query("relationships", _REL)
def relationships(spark, d):
    return asgraph.relationships(_as_hops(spark, d))


TRI = "tr0 AS (SELECT asn AS a1, lead(asn, 1) OVER (PARTITION BY trace_id ORDER BY apos) AS a2, lead(asn, 2) OVER (PARTITION BY trace_id ORDER BY apos) AS a3 FROM ashops), tri AS (SELECT a1, a2, a3 FROM tr0 WHERE a3 IS NOT NULL UNION SELECT a3, a2, a1 FROM tr0 WHERE a3 IS NOT NULL)"


@query("triples", f"{A}, {TRI} SELECT * FROM tri")
def triples(spark, d):
    return asgraph.triples(_as_hops(spark, d))


#: dist(a, d, dist): hops between ASes, enough for the full mesh of the supplier traces.
_NEAR = "dist AS (SELECT a, a AS d, 0 AS dist FROM (SELECT DISTINCT a FROM adjacency) UNION ALL SELECT a, b, 1 FROM adjacency UNION ALL SELECT DISTINCT x.a, y.b, 2 FROM adjacency x JOIN adjacency y ON x.b = y.a WHERE x.a <> y.b AND NOT EXISTS (SELECT 1 FROM adjacency z WHERE z.a = x.a AND z.b = y.b))"
_PREF = f"""{A}, {ADJ}, p AS (SELECT trace_id, apos, asn AS a1, lead(asn) OVER w AS took, count(*) OVER (PARTITION BY trace_id) AS n, last_value(asn) OVER (PARTITION BY trace_id ORDER BY apos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS d, list(asn) OVER (PARTITION BY trace_id ORDER BY apos ROWS UNBOUNDED PRECEDING) AS passed FROM ashops WINDOW w AS (PARTITION BY trace_id ORDER BY apos)),
{_NEAR},
v AS (SELECT a1, took AS better, x.b AS worse, count(*) AS n FROM p JOIN adjacency x ON x.a = a1 JOIN dist s ON s.a = x.b AND s.d = p.d WHERE took IS NOT NULL AND x.b <> took AND NOT list_contains(passed, x.b) AND s.dist = p.n - apos - 1 GROUP BY ALL)
SELECT v.a1, v.better, v.worse, v.n, coalesce(r.n, 0) AS n_rev FROM v LEFT JOIN v r ON v.a1 = r.a1 AND v.better = r.worse AND v.worse = r.better WHERE v.n >= 3 * coalesce(r.n, 0)"""


@query("preferences", _PREF)
def preferences(spark, d):
    return asgraph.preferences(_as_hops(spark, d))


@query("providers_as", f"{A}, l AS (SELECT asn, lag(asn) OVER w AS provider, apos, count(*) OVER (PARTITION BY trace_id) AS n FROM ashops WINDOW w AS (PARTITION BY trace_id ORDER BY apos)) SELECT DISTINCT asn, provider FROM l WHERE apos = n AND provider IS NOT NULL")
def providers_as(spark, d):
    return asgraph.providers(_as_hops(spark, d))


@query("providers_prefix", f"{A}, l AS (SELECT asn, prefix, lag(asn) OVER w AS provider, apos, count(*) OVER (PARTITION BY trace_id) AS n FROM ashops WINDOW w AS (PARTITION BY trace_id ORDER BY apos)) SELECT DISTINCT asn, prefix, provider FROM l WHERE apos = n AND provider IS NOT NULL")
def providers_prefix(spark, d):
    return asgraph.providers(_as_hops(spark, d), "prefix")


@query("providers_strict", f"{A}, l AS (SELECT asn, lag(asn) OVER w AS provider, apos, count(*) OVER (PARTITION BY trace_id) AS n FROM ashops WINDOW w AS (PARTITION BY trace_id ORDER BY apos)), p AS (SELECT DISTINCT asn, provider FROM l WHERE apos = n AND provider IS NOT NULL), u AS (SELECT asn, count(DISTINCT provider) AS n FROM l WHERE provider IS NOT NULL GROUP BY asn), c AS (SELECT asn, count(*) AS n FROM p GROUP BY asn) SELECT p.asn, p.provider FROM p JOIN c USING (asn) JOIN u USING (asn) WHERE c.n < u.n")
def providers_strict(spark, d):
    return asgraph.strict_providers(_as_hops(spark, d))


@query("upstreams", f"{A} SELECT DISTINCT asn, upstream FROM (SELECT asn, lag(asn) OVER (PARTITION BY trace_id ORDER BY apos) AS upstream FROM ashops) WHERE upstream IS NOT NULL")
def upstreams(spark, d):
    return asgraph.upstreams(_as_hops(spark, d))


@query("atlas_sizes", f"{A}, {STEPS}, {ADJ}, {TRI} SELECT 'links' AS dataset, count(*) AS entries FROM (SELECT DISTINCT u, v FROM st) UNION ALL SELECT 'loss', count(*) FROM (SELECT u, v FROM st GROUP BY u, v HAVING avg(loss) > 0) UNION ALL SELECT 'degrees', count(DISTINCT a) FROM adjacency UNION ALL SELECT 'triples', count(*) FROM tri UNION ALL SELECT 'prefix_cluster', count(*) FROM (SELECT DISTINCT dst, prefix FROM hops)")
def atlas_sizes(spark, d):
    h = written(supplier_hops(spark, d))
    ap = as_hops(h)
    at = links.supplier_atlas(h)
    return size.entries({"links": at, "loss": at.where("loss > 0"), "degrees": asgraph.degrees(ap), "triples": asgraph.triples(ap), "prefix_cluster": prefix.to_cluster(h)})


@query("middle_as_share", f"{A}, {TRI} SELECT count(DISTINCT a2) AS middles, (SELECT count(DISTINCT asn) FROM hops) AS ases, round(count(DISTINCT a2) / (SELECT count(DISTINCT asn) FROM hops), 6) AS share FROM tri")
def middle_as_share(spark, d):
    return size.middle_share(triples(spark, d), table(spark, d, "supplier").join(table(spark, d, "lineitem", "l_suppkey"), F.col("s_suppkey") == F.col("l_suppkey"), "left_semi").select(F.col("s_nationkey").alias("asn")))


@query("sibling_share", f"WITH rel AS ({_REL}), {_REL[5:_REL.index('r AS (SELECT trace_id')].rstrip().rstrip(',')}, best AS (SELECT asn FROM deg ORDER BY degree DESC, asn LIMIT 100) SELECT count(*) AS edges, count(*) FILTER (WHERE kind = 'sibling') AS siblings, round(count(*) FILTER (WHERE kind = 'sibling') / nullif(count(*), 0), 6) AS share FROM rel WHERE a < b AND a IN (SELECT asn FROM best) AND b IN (SELECT asn FROM best)")
def sibling_share(spark, d):
    ap = written(_as_hops(spark, d))
    return M.sibling_share(asgraph.relationships(ap), asgraph.degrees(ap), 100)


def _halves(spark, d):
    h = supplier_hops(spark, d)
    at = links.steps(h.withColumn("odd", F.year("day") % 2), "loss", "odd")
    g = at.groupBy("odd", "u", "v").agg(F.round(F.avg("loss"), 6).alias("loss"))
    return g.where("odd = 0").drop("odd"), g.where("odd = 1").drop("odd")


_HALF = f"{HOPS_SQL}, s0 AS (SELECT cluster AS u, lead(cluster) OVER w AS v, lead(loss) OVER w AS loss, year(day) % 2 AS odd FROM hops WINDOW w AS (PARTITION BY trace_id ORDER BY pos)), g AS (SELECT odd, u, v, round(avg(loss), 6) AS loss FROM s0 WHERE v IS NOT NULL AND u <> v GROUP BY ALL)"
_CHANGED = {"value": "a.loss IS DISTINCT FROM b.loss", "flip": "(a.loss > 0) <> (b.loss > 0)"}


def _delta_sql(mode: str) -> str:
    return f"WITH {_HALF}, a AS (SELECT * FROM g WHERE odd = 0), b AS (SELECT * FROM g WHERE odd = 1), m AS (SELECT a.u AS au, a.v AS av, a.loss AS al, b.u AS bu, b.v AS bv, b.loss AS bl FROM a FULL JOIN b ON a.u = b.u AND a.v = b.v WHERE a.u IS NULL OR b.u IS NULL OR {_CHANGED[mode]}) SELECT '-' AS op, au AS u, av AS v, al AS loss FROM m WHERE au IS NOT NULL UNION ALL SELECT '+', bu, bv, bl FROM m WHERE bu IS NOT NULL"


@query("atlas_delta", _delta_sql("value"))
def atlas_delta(spark, d):
    return delta.diff(*_halves(spark, d), ["u", "v"])


@query("atlas_delta_flips", _delta_sql("flip"))
def atlas_delta_flips(spark, d):
    return delta.diff(*_halves(spark, d), ["u", "v"], "flip")


@query("delta_apply", f"WITH {_HALF} SELECT u, v, loss FROM g WHERE odd = 1")
def delta_apply(spark, d):
    prev, cur = _halves(spark, d)
    return delta.apply(prev, delta.diff(prev, cur, ["u", "v"]), ["u", "v"])


@query("delta_sizes", f"WITH x AS ({_delta_sql('value')}) SELECT 'links' AS dataset, op, count(*) AS entries FROM x GROUP BY op")
def delta_sizes(spark, d):
    return size.delta_entries({"links": atlas_delta(spark, d)})


@query("growth_curve", f"{H}, {STEPS}, o AS (SELECT u, v, src % 97 AS vantage FROM st), f AS (SELECT u, v, min(vantage) AS vantage FROM o GROUP BY u, v), p AS (SELECT vantage, count(*) AS n FROM f GROUP BY vantage) SELECT vantage, coalesce(n, 0) AS added, CAST(sum(coalesce(n, 0)) OVER (ORDER BY vantage) AS BIGINT) AS total FROM (SELECT DISTINCT vantage FROM o) LEFT JOIN p USING (vantage)")
def growth_curve(spark, d):
    obs = links.steps(supplier_hops(spark, d)).select("u", "v", (F.col("src") % 97).alias("vantage"))
    return delta.first_seen(obs, ["u", "v"], "vantage")


@query("growth_by_agents", f"{A}, {STEPS}, ag AS (SELECT DISTINCT u, v FROM st WHERE src % 7 = 3 EXCEPT SELECT DISTINCT u, v FROM st WHERE src % 7 <> 3), t0 AS (SELECT src, asn AS a1, lead(asn, 1) OVER w AS a2, lead(asn, 2) OVER w AS a3 FROM ashops WINDOW w AS (PARTITION BY trace_id ORDER BY apos)), tn AS (SELECT DISTINCT a1, a2, a3 FROM t0 WHERE a3 IS NOT NULL AND src % 7 = 3 EXCEPT SELECT DISTINCT a1, a2, a3 FROM t0 WHERE a3 IS NOT NULL AND src % 7 <> 3) SELECT 'links' AS dataset, (SELECT count(*) FROM ag) AS added UNION ALL SELECT 'triples', (SELECT count(*) FROM tn)")
def growth_by_agents(spark, d):
    h = written(supplier_hops(spark, d))
    own, rest = h.where("src % 7 = 3"), h.where("src % 7 <> 3")
    pair = lambda x: links.extract(x).select("u", "v")
    tri = lambda x: asgraph.triples(as_hops(x), symmetric=False)
    one = lambda name, df: df.agg(F.count(F.lit(1)).alias("added")).select(F.lit(name).alias("dataset"), "added")
    return one("links", pair(own).join(pair(rest), ["u", "v"], "left_anti")).unionByName(one("triples", tri(own).join(tri(rest), ["a1", "a2", "a3"], "left_anti")))


@query("probe_cost", f"{H} SELECT CAST(day AS VARCHAR) AS day, src, count(*) AS probes, count(*) * 1000 AS bytes FROM hops GROUP BY day, src")
def probe_cost(spark, d):
    return size.probe_cost(supplier_hops(spark, d)).withColumn("day", F.col("day").cast("string"))


@query("design_alternatives", f"{H}, {STEPS}, c AS (SELECT (SELECT count(*) FROM (SELECT DISTINCT u, v FROM st)) AS l, count(*) AS h, count(DISTINCT src) AS s, count(DISTINCT dst) AS d, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM hops)) AS n FROM hops) SELECT 'link atlas' AS design, l::DOUBLE AS entries, 1.0::DOUBLE AS answerable FROM c UNION ALL SELECT 'path atlas', h, 1.0 FROM c UNION ALL SELECT 'own view', round(h / s, 6), round(n / (s * d), 6) FROM c UNION ALL SELECT 'uncoordinated', h, round(n / (s * d), 6) FROM c")
def design_alternatives(spark, d):
    return size.alternatives(written(supplier_hops(spark, d))).select("design", F.round("entries", 6).alias("entries"), F.round("answerable", 6).alias("answerable"))


@query("forwarding_table", f"{H}, s AS (SELECT cluster, dst, lead(cluster) OVER (PARTITION BY trace_id ORDER BY pos) AS next FROM hops), n AS (SELECT cluster, dst, next, count(*) AS n FROM s WHERE next IS NOT NULL AND next <> cluster GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY cluster, dst ORDER BY n DESC, next) AS r FROM n) SELECT cluster, dst, next, n FROM r WHERE r = 1")
def forwarding_table(spark, d):
    from routeatlas.baselines.simple import forwarding_table as build

    return build(supplier_hops(spark, d))


@query("pruned_links", f"{H}, {STEPS} SELECT u, v, count(*) AS support FROM st GROUP BY u, v HAVING count(*) >= 3")
def pruned_links(spark, d):
    return size.prune(link_table(spark, d), 3)


@query("bottleneck", f"{H}, s AS (SELECT trace_id, cluster AS u, lead(cluster) OVER w AS v, lead(capacity) OVER w AS capacity FROM hops WINDOW w AS (PARTITION BY trace_id ORDER BY pos)), x AS (SELECT * FROM s WHERE v IS NOT NULL AND u <> v), l AS (SELECT u, v, max(capacity) AS capacity FROM x GROUP BY u, v) SELECT trace_id, min(l.capacity) AS capacity FROM x JOIN l USING (u, v) GROUP BY trace_id")
def bottleneck(spark, d):
    from routeatlas.plans.predict import bottleneck_of

    h = normalise(supplier_hops(spark, d))
    paths = h.groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster"))).alias("p")).select("trace_id", F.col("p.cluster").alias("path"))
    return bottleneck_of(paths, links.steps(supplier_hops(spark, d), "capacity"), ["trace_id"])


_PATHS = f"{H}, {STEPS}, l AS (SELECT u, v, round(avg(rtt_step), 6) AS latency_ms, round(avg(loss), 6) AS loss FROM st GROUP BY u, v)"


def _paths(spark, d):
    h = normalise(supplier_hops(spark, d))
    return h.groupBy("trace_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cluster"))).alias("p")).select("trace_id", F.col("p.cluster").alias("path"))


@query("path_latency", f"{_PATHS} SELECT trace_id, round(sum(l.latency_ms), 6) AS latency_ms FROM st JOIN l USING (u, v) GROUP BY trace_id")
def path_latency(spark, d):
    from routeatlas.plans.predict import latency_of

    return latency_of(_paths(spark, d), annotated_links(spark, d), ["trace_id"]).withColumn("latency_ms", F.round("latency_ms", 6))


@query("path_loss", f"{_PATHS} SELECT trace_id, round(1 - exp(sum(ln(1 - l.loss))) + 1e-9, 6) AS loss FROM st JOIN l USING (u, v) GROUP BY trace_id")
def path_loss(spark, d):
    from routeatlas.plans.predict import loss_of

    return loss_of(_paths(spark, d), annotated_links(spark, d), ["trace_id"]).withColumn("loss", F.round(F.col("loss") + 1e-9, 6))


@query("jaccard_consecutive", f"{H}, s AS (SELECT trace_id, min(src) AS src, min(day) AS day, list(DISTINCT cluster) AS c FROM hops GROUP BY trace_id), p AS (SELECT src, trace_id, c, lag(c) OVER (PARTITION BY src ORDER BY day, trace_id) AS b FROM s) SELECT src, trace_id, round(len(list_intersect(c, b)) / (len(c) + len(b) - len(list_intersect(c, b))), 6) AS similarity FROM p WHERE b IS NOT NULL")
def jaccard_consecutive(spark, d):
    return M.consecutive(supplier_hops(spark, d)).withColumn("similarity", F.round("similarity", 6))


@query("jaccard_hist", f"{H}, s AS (SELECT trace_id, min(src) AS src, min(day) AS day, list(DISTINCT asn) AS c FROM hops GROUP BY trace_id), p AS (SELECT src, trace_id, c, lag(c) OVER (PARTITION BY src ORDER BY day, trace_id) AS b FROM s), j AS (SELECT len(list_intersect(c, b)) / (len(c) + len(b) - len(list_intersect(c, b))) AS similarity FROM p WHERE b IS NOT NULL) SELECT CAST(least(floor(similarity / 0.05::DOUBLE + 1e-9::DOUBLE), 19) AS INT) AS bin, count(*) AS n FROM j GROUP BY 1")
def jaccard_hist(spark, d):
    return M.histogram(M.consecutive(supplier_hops(spark, d), "asn"))


_BUCKETS = "b AS (SELECT user_id % 10 AS path, CAST(floor(epoch(ts) / 21600) AS BIGINT) AS bucket, bool_or(event_type = 'error') AS lossy FROM events GROUP BY ALL)"


def probe_buckets(spark, d, hours: int = 6):
    e = table(spark, d, "events", "ts", "user_id", "event_type")
    sec = F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000
    return e.groupBy((F.col("user_id") % 10).alias("path"), F.floor(sec / (hours * 3600)).alias("bucket")).agg(F.bool_or(F.col("event_type") == "error").alias("lossy"))


@query("loss_persistence", f"WITH {_BUCKETS}, t AS (SELECT path, lag, bucket + lag AS later FROM b, (VALUES (1), (2), (4)) x(lag) WHERE lossy) SELECT lag, count(*) AS n, round(avg(CASE WHEN b.lossy THEN 1.0 ELSE 0.0 END), 6) AS still FROM t JOIN b ON t.path = b.path AND t.later = b.bucket GROUP BY lag")
def loss_persistence(spark, d):
    return M.loss_persistence(probe_buckets(spark, d))


@query("planted_clusters", f"{P} SELECT cluster, asn, rank, loc FROM clusters")
def planted_clusters(spark, d):
    return planted.clusters(spark, d)


@query("planted_adjacencies", f"{P} SELECT a, b, kind FROM adj")
def planted_adjacencies(spark, d):
    return planted.adjacencies(spark, d).select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"), "kind")


@query("planted_links", f"{P} SELECT u, v, as_u, as_v, latency_ms, round(loss, 6) AS loss FROM plinks")
def planted_links(spark, d):
    return planted.links(spark, d).withColumn("loss", F.round("loss", 6))


@query("up_down_edges", f"""{P}, rel AS (SELECT a, b, kind FROM adj UNION ALL SELECT b, a, CASE kind WHEN 'provider' THEN 'customer' ELSE kind END FROM adj),
l AS (SELECT p.*, CASE WHEN as_u = as_v THEN 'inside' ELSE kind END AS said FROM plinks p LEFT JOIN rel ON rel.a = as_v AND rel.b = as_u),
x AS (SELECT u, v, la, lb, latency_ms FROM l JOIN (VALUES ('inside', 1, 1), ('inside', 0, 0), ('provider', 1, 1), ('customer', 0, 0), ('peer', 1, 0)) k(said, la, lb) USING (said) UNION ALL SELECT cluster, cluster, 1, 0, 0 FROM clusters)
SELECT u + la * 4294967296 AS v, v + lb * 4294967296 AS w, CAST(round(latency_ms * 1000) AS BIGINT) AS us FROM x""")
def up_down_edges(spark, d):
    from routeatlas.plans import expand
    from routeatlas.plans.policy import BASE

    return expand.up_down(planted.links(spark, d), planted_relations(spark, d), BASE).select("v", "w", "us")


def planted_relations(spark, d):
    adj = planted.adjacencies(spark, d)
    back = F.when(F.col("kind") == "provider", "customer").otherwise(F.col("kind"))
    return adj.unionByName(adj.select(F.col("b").alias("a"), F.col("a").alias("b"), back.alias("kind")))


@query("as_distance", f"WITH RECURSIVE {planted.PLANTED_SQL}, nb AS (SELECT a, b FROM adj UNION SELECT b, a FROM adj), r(a, d, dist) AS (SELECT DISTINCT a, a, 0 FROM nb UNION SELECT nb.a, r.d, r.dist + 1 FROM r JOIN nb ON nb.b = r.a WHERE r.dist < 6) SELECT a, d, min(dist) AS dist FROM r GROUP BY a, d")
def as_distance(spark, d):
    rel = planted_relations(spark, d)
    return asgraph.as_distance(written(rel.select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"))))
