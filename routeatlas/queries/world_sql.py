"""The planted Internet's routes, traces and measurements in SQL: what oracles of the evaluation are built on.

Each text is a list of common table expressions that follow `planted.PLANTED_SQL` in one WITH RECURSIVE clause:
ROUTES (AS paths of the hidden policy), PAIRS (who measures whom), WALKS (cluster paths between all asked pairs),
TRACES (hops with RTTs), and on top of them what predictors learn.
"""

from __future__ import annotations

from routeatlas.sources.planted import HELD_OUT, LATE_PAIRS, PLANTED_SQL, SEED, TARGETS

MIX = "(({key}) * 2654435761 + {seed} * 40503) % 4294967296"
HEAD = f"WITH RECURSIVE {PLANTED_SQL}"
_LATE = ", ".join(f"({a}, {b})" for a, b in LATE_PAIRS)
ROUNDS = 40


def routes(day: int = 1, name: str = "routes") -> str:
    """name(d, a, path): the AS path from every AS a to d after as many rounds of choices as the world makes."""
    tie = f"CASE WHEN x.a % 3 = 0 THEN (x.b * {'CASE WHEN x.a % 12 = 0 THEN 15 ELSE 13 END' if day > 1 else 13} + x.a * 7) % 97 ELSE x.ms END"
    return f"""{name}_nb AS (SELECT n.a, n.b, n.kind, min(l.latency_ms) AS ms FROM (SELECT a, b, CASE kind WHEN 'provider' THEN 0 ELSE 1 END AS kind FROM adj UNION ALL SELECT b, a, CASE kind WHEN 'provider' THEN 2 ELSE 1 END FROM adj) n JOIN plinks l ON l.as_u = n.a AND l.as_v = n.b GROUP BY ALL),
{name}_it(it, d, a, path) AS (SELECT 0, asn, asn, [asn] FROM kinds UNION ALL
 SELECT it + 1, d, a, arg_min(path, key) FROM (
  SELECT r.it, r.d, r.a, r.path, {{'r': 0, 'n': 0, 't': 0.0::DOUBLE, 'b': -1}} AS key FROM {name}_it r WHERE r.a = r.d
  UNION ALL
  SELECT r.it, r.d, x.a, list_prepend(x.a, r.path), {{'r': CASE WHEN x.a BETWEEN 6 AND 29 AND x.a % 4 = 2 AND x.kind = 2 AND x.b = x.a % 6 THEN 0 ELSE x.kind END, 'n': len(r.path)::INT, 't': ({tie})::DOUBLE, 'b': x.b::INT}}
  FROM {name}_it r JOIN {name}_nb x ON x.b = r.a LEFT JOIN {name}_nb y ON y.a = r.a AND y.b = r.path[2]
  WHERE x.a <> r.d AND NOT list_contains(r.path, x.a) AND CASE
   WHEN r.a = r.d THEN NOT (x.kind = 0 AND r.d BETWEEN 6 AND 29 AND r.d % 3 = 0 AND x.a <> r.d % 6) AND NOT (x.kind = 0 AND r.d >= 30 AND r.d % 4 = 0 AND x.a = 6 + (r.d * 11 + 7) % 24 AND x.a NOT IN (6 + r.d % 24, 6 + (r.d * 5 + 3) % 24))
   WHEN y.kind = 0 THEN NOT (r.a BETWEEN 6 AND 29 AND r.a % 4 = 1 AND x.kind = 1)
   ELSE x.kind = 2 END
 ) o WHERE it < {ROUNDS} GROUP BY it, d, a),
{name} AS (SELECT d, a, path FROM {name}_it WHERE it = {ROUNDS})"""


_KEY = MIX.format(key="s.src * 4099 % 65521 * 32749 % 2147483647 + x.cluster", seed=SEED)
#: protocol(src, dst, use) as planted.protocol deals it.
PAIRS = f"""firsts AS (SELECT cluster AS src, asn FROM clusters WHERE asn >= 30 AND rank = 1),
held AS (SELECT src FROM firsts WHERE asn % 3 = 0 ORDER BY asn LIMIT {HELD_OUT}),
drawn AS (SELECT src, dst, CASE WHEN r <= {TARGETS} THEN 'validate' ELSE 'own' END AS use FROM (SELECT s.src, x.cluster AS dst, row_number() OVER (PARTITION BY s.src ORDER BY {_KEY}, x.cluster) AS r FROM held s JOIN clusters x ON s.src <> x.cluster) WHERE r <= {2 * TARGETS}),
valid AS (SELECT src, dst FROM drawn WHERE use = 'validate'),
hosts AS (SELECT src, dst FROM (SELECT s.src, x.cluster AS dst, row_number() OVER (PARTITION BY s.src ORDER BY {_KEY}, x.cluster) AS r FROM (SELECT cluster AS src FROM clusters WHERE cluster NOT IN (SELECT src FROM held)) s JOIN clusters x ON s.src <> x.cluster WHERE NOT EXISTS (SELECT 1 FROM valid v WHERE v.src = x.cluster AND v.dst = s.src)) WHERE r <= {TARGETS}),
used AS (SELECT src, dst, true AS own FROM drawn WHERE use = 'own' UNION ALL SELECT src, dst, true FROM hosts UNION ALL SELECT f.src, x.cluster, false FROM firsts f JOIN clusters x ON f.src <> x.cluster WHERE f.src NOT IN (SELECT src FROM held))"""


def walks(pairs: str, routes_: str = "routes", name: str = "walks") -> str:
    """name(s, t, path, ms): the cluster path and one-way latency of each (s, t) of `pairs` that has a route."""
    return f"""{name}_at AS (SELECT x.cluster, x.asn, x.rank, coalesce(sum(l.latency_ms) OVER (PARTITION BY x.asn ORDER BY x.rank), 0.0) AS far FROM clusters x LEFT JOIN clusters y ON y.asn = x.asn AND y.rank = x.rank - 1 LEFT JOIN plinks l ON l.u = y.cluster AND l.v = x.cluster),
{name}_in AS (SELECT a.cluster AS u, b.cluster AS v, abs(a.far - b.far) AS ms, coalesce(list(m.cluster ORDER BY CASE WHEN a.rank < b.rank THEN m.rank ELSE -m.rank END) FILTER (WHERE m.cluster IS NOT NULL), []) AS way FROM {name}_at a JOIN {name}_at b ON a.asn = b.asn LEFT JOIN {name}_at m ON m.asn = a.asn AND ((m.rank > a.rank AND m.rank <= b.rank) OR (m.rank < a.rank AND m.rank >= b.rank)) GROUP BY ALL),
{name}_x AS (SELECT as_u, as_v, u AS e, v AS g, latency_ms AS ms FROM plinks WHERE as_u <> as_v),
{name}_on AS (SELECT x.g, y.as_u AS b, y.as_v AS nx, min(i.ms) AS ms FROM {name}_x x JOIN {name}_x y ON y.as_u = x.as_v JOIN {name}_in i ON i.u = x.g AND i.v = y.e GROUP BY ALL),
{name}_st(i, s, t, u, path, ms, route) AS (SELECT 1, p.s, p.t, p.s, [p.s], 0.0::DOUBLE, r.path FROM (SELECT DISTINCT s, t FROM ({pairs})) p JOIN clusters a ON a.cluster = p.s JOIN clusters b ON b.cluster = p.t JOIN {routes_} r ON r.d = b.asn AND r.a = a.asn
 UNION ALL SELECT i + 1, s, t, m.g, path || way || [m.g], ms + m.ems + m.xms, route FROM (
  SELECT w.i, w.s, w.t, any_value(w.path) AS path, any_value(w.ms) AS ms, any_value(w.route) AS route, arg_min({{'g': x.g, 'ems': n.ms, 'xms': x.ms}}, {{'k': n.ms + CASE WHEN (least(x.as_u, x.as_v), greatest(x.as_u, x.as_v)) IN ({_LATE}) THEN x.ms + CASE WHEN len(w.route) = w.i + 1 THEN z.ms ELSE o.ms END ELSE 0 END, 'e': x.e, 'g': x.g}}) AS m,
   arg_min(n.way, {{'k': n.ms + CASE WHEN (least(x.as_u, x.as_v), greatest(x.as_u, x.as_v)) IN ({_LATE}) THEN x.ms + CASE WHEN len(w.route) = w.i + 1 THEN z.ms ELSE o.ms END ELSE 0 END, 'e': x.e, 'g': x.g}}) AS way
  FROM {name}_st w JOIN {name}_x x ON x.as_u = w.route[w.i] AND x.as_v = w.route[w.i + 1] JOIN {name}_in n ON n.u = w.u AND n.v = x.e LEFT JOIN {name}_on o ON o.g = x.g AND o.b = x.as_v AND o.nx = w.route[w.i + 2] LEFT JOIN {name}_in z ON z.u = x.g AND z.v = w.t
  WHERE w.i < len(w.route) GROUP BY w.i, w.s, w.t)),
{name} AS (SELECT s, t, path || n.way AS path, w.ms + n.ms AS ms, route FROM {name}_st w JOIN {name}_in n ON n.u = w.u AND n.v = w.t WHERE w.i = len(w.route))"""


#: hops(trace_id, pos, src, dst, cluster, asn, rtt, own) of all that is measured; walks must cover all pairs.
TRACES = """hops0 AS (SELECT (u.src * 100003 + u.dst) AS k, u.src, u.dst, u.own, unnest(w.path) AS cluster, unnest(range(1, len(w.path) + 1)) AS pos FROM used u JOIN walks w ON w.s = u.src AND w.t = u.dst),
hops1 AS (SELECT h.*, c.asn, coalesce(sum(l.latency_ms) OVER (PARTITION BY h.k, h.own ORDER BY h.pos), 0.0) AS ms FROM (SELECT *, lag(cluster) OVER (PARTITION BY k, own ORDER BY pos) AS before FROM hops0) h JOIN clusters c USING (cluster) LEFT JOIN plinks l ON l.u = h.before AND l.v = h.cluster),
hops AS (SELECT k * 2 + own::INT AS trace_id, pos, src, dst, cluster, asn, own, ms + coalesce(b.ms, h.ms) + ((k + pos - 1) % 7) / 10 AS rtt FROM (SELECT k, src, dst, own, cluster, pos, asn, ms FROM hops1) h LEFT JOIN (SELECT s, t, ms FROM walks) b(s, t, bms) ON b.s = h.cluster AND b.t = h.src)""".replace("coalesce(b.ms, h.ms)", "coalesce(b.bms, h.ms)")
ALL_PAIRS = "SELECT x.cluster AS s, y.cluster AS t FROM clusters x, clusters y"
#: Everything up to the traces.
WORLD = f"{HEAD}, {routes()}, {PAIRS}, {walks(ALL_PAIRS)}, {TRACES}"
#: truth(src, dst, path, as_path, ms, back_ms) of the validation pairs.
TRUTH = "truth AS (SELECT v.src, v.dst, f.path, f.route AS as_path, f.ms, b.ms AS back_ms FROM valid v JOIN walks f ON f.s = v.src AND f.t = v.dst LEFT JOIN walks b ON b.s = v.dst AND b.t = v.src)"
TRUTH_ONLY = f"{HEAD}, {routes()}, {PAIRS}, {walks('SELECT src AS s, dst AS t FROM valid UNION ALL SELECT dst, src FROM valid')}, {TRUTH}"

# ---- what is learnt from the traces ---------------------------------------------------------------

STEPS = "st AS (SELECT * FROM (SELECT trace_id, pos, src, own, cluster AS u, asn AS as_u, rtt AS r0, lead(cluster) OVER w AS v, lead(asn) OVER w AS as_v, lead(rtt) OVER w AS r1 FROM hops WINDOW w AS (PARTITION BY trace_id ORDER BY pos)) WHERE v IS NOT NULL AND u <> v)"
#: sym(u, v): links of traces whose reverse was measured over the same clusters; bylat: latency of all links by RTT differences.
SYMMETRIC = """sets AS (SELECT trace_id, arg_min(cluster, pos) AS s, arg_max(cluster, pos) AS d, list_sort(list(DISTINCT cluster)) AS cs FROM hops GROUP BY trace_id),
symt AS (SELECT trace_id FROM sets a WHERE EXISTS (SELECT 1 FROM sets b WHERE b.s = a.d AND b.d = a.s AND b.cs = a.cs)),
symp AS (SELECT DISTINCT u, v FROM st WHERE trace_id IN (SELECT trace_id FROM symt)),
sym AS (SELECT a.u, a.v FROM symp a JOIN symp b ON a.u = b.v AND a.v = b.u),
bylat AS (SELECT u, v, any_value(as_u) AS as_u, any_value(as_v) AS as_v, median(greatest((r1 - r0) / 2, 0.0)) AS latency_ms FROM st GROUP BY u, v)"""
#: ashops(trace_id, apos, asn) of the traces and of the BGP paths that every tenth AS announces.
AS_HOPS = """trhops AS (SELECT trace_id, row_number() OVER (PARTITION BY trace_id ORDER BY pos) AS apos, asn FROM (SELECT *, lag(asn) OVER (PARTITION BY trace_id ORDER BY pos) AS before FROM hops) WHERE before IS DISTINCT FROM asn),
ashops AS (SELECT * FROM trhops UNION ALL SELECT -(d * 100000 + a) - 1, unnest(range(1, len(path) + 1)), unnest(path) FROM routes WHERE a % 10 = 1)"""
ADJACENT = "pr AS (SELECT DISTINCT asn AS a, nx AS b FROM (SELECT asn, lead(asn) OVER (PARTITION BY trace_id ORDER BY apos) AS nx FROM ashops) WHERE nx IS NOT NULL AND asn <> nx), adjacency AS (SELECT a, b FROM pr UNION SELECT b, a FROM pr)"
_DRAW = MIX.format(key="((x.u * 4099 + x.v * 613 + o.range * 131071 + i.range * 7919) % 2147483647)", seed=51)
#: loss(u, v, loss): the median of what two observers' hundred probes say.
LOSS = f"loss AS (SELECT u, v, median(p) AS loss FROM (SELECT x.u, x.v, o.range, avg(CASE WHEN {_DRAW} % 10007 / 10007.0::DOUBLE < x.loss THEN 1.0::DOUBLE ELSE 0.0 END) AS p FROM (SELECT DISTINCT l.u, l.v, l.loss FROM plinks l JOIN st USING (u, v)) x, range(2) o, range(1, 101) i GROUP BY ALL) GROUP BY u, v)"
_QUANTILES = ", ".join(f"round(quantile_cont(e, {q}), 6) AS q{round(q * 100)}" for q in (0.1, 0.25, 0.5, 0.75, 0.9, 0.95, 1.0))

COVERAGE = f"{WORLD}, {TRUTH}, {STEPS}, have AS (SELECT DISTINCT u, v, true AS have FROM st), tl AS (SELECT src, dst, unnest(path[:-2]) AS u, unnest(path[2:]) AS v FROM truth), g AS (SELECT src, dst, bool_or(have IS NULL) AS lacks FROM tl LEFT JOIN have USING (u, v) GROUP BY src, dst) SELECT count(*) AS n, round(avg(lacks::INT), 6) AS gap FROM g"

STATIONARY = f"""{HEAD}, {routes()}, {routes(2, "later")}, {PAIRS}, vp AS (SELECT src AS s, dst AS t FROM used WHERE NOT own), {walks("SELECT * FROM vp")}, {walks("SELECT * FROM vp", "later", "then_")},
x AS (SELECT len(list_intersect(list_distinct(a.path), list_distinct(b.path))) / len(list_distinct(a.path || b.path)) AS s FROM walks a JOIN then_ b USING (s, t))
SELECT count(*) AS n, round(avg((s >= 0.75)::INT), 6) AS ge75, round(avg((s >= 0.9)::INT), 6) AS ge90, round(avg((s >= 1)::INT), 6) AS same FROM x"""

_LATER = PLANTED_SQL[PLANTED_SQL.index("plinks AS (") + len("plinks AS (") : -1].replace("(u * 31 + v * 17)", "(u * 31 + v * 17 + 1)").replace("(u + v) % 10", "(u + v + 1) % 10")
DELTA = f"""{HEAD}, later AS ({_LATER}), m AS (SELECT a.loss AS x, b.loss AS y FROM plinks a JOIN later b USING (u, v)),
c AS (SELECT 'value' AS mode FROM m WHERE x <> y UNION ALL SELECT 'flip' FROM m WHERE (x > 0) <> (y > 0))
SELECT op, mode, count(*) AS entries FROM c, (VALUES ('-'), ('+')) o(op) GROUP BY op, mode"""

FORWARD = f"""{WORLD}, {TRUTH}, fs AS (SELECT cluster, dst, nx, count(*) AS n FROM (SELECT cluster, dst, lead(cluster) OVER (PARTITION BY trace_id ORDER BY pos) AS nx FROM hops) WHERE nx IS NOT NULL AND nx <> cluster GROUP BY ALL),
ft AS (SELECT cluster, dst, arg_max(nx, {{'n': n, 'x': -nx}}) AS nx FROM fs GROUP BY cluster, dst),
fw(i, src, dst, here, path) AS (SELECT 0, src, dst, src, [src] FROM valid UNION ALL SELECT i + 1, w.src, w.dst, f.nx, list_append(w.path, f.nx) FROM fw w JOIN ft f ON f.cluster = w.here AND f.dst = w.dst WHERE w.here <> w.dst AND i < 20 AND NOT list_contains(w.path, f.nx))
SELECT count(*) AS n, round(avg(CASE WHEN g.path = t.path THEN 1.0 ELSE 0.0 END), 6) AS cluster_exact, (SELECT count(*) FROM ft) AS entries FROM truth t LEFT JOIN (SELECT * FROM fw WHERE here = dst) g USING (src, dst)"""

MEASURED = f"""{WORLD}, {STEPS}, {SYMMETRIC}, e AS (SELECT 'all' AS how, u, v, latency_ms FROM bylat UNION ALL SELECT 'symmetric', u, v, b.latency_ms FROM bylat b SEMI JOIN sym USING (u, v))
SELECT how, count(*) AS asked, count(*) AS n, {_QUANTILES} FROM (SELECT how, abs(e.latency_ms - l.latency_ms) AS e FROM e JOIN plinks l USING (u, v)) GROUP BY how"""

LATE_EXIT = f"""{WORLD}, {STEPS}, {SYMMETRIC},
inl AS (SELECT u, v, min(latency_ms) AS ms FROM (SELECT u, v, latency_ms FROM bylat WHERE as_u = as_v UNION ALL SELECT v, u, latency_ms FROM bylat WHERE as_u = as_v) GROUP BY u, v),
near(v, w, us, n) AS (SELECT u, v, CAST(round(ms * 1000) AS BIGINT), 1 FROM inl UNION ALL SELECT n.v, i.v, n.us + CAST(round(i.ms * 1000) AS BIGINT), n.n + 1 FROM near n JOIN inl i ON i.u = n.w WHERE i.v <> n.v AND n.n < 6),
ind AS (SELECT v, w, min(us) / 1000.0::DOUBLE AS ms FROM near GROUP BY v, w UNION ALL SELECT cluster, cluster, 0.0::DOUBLE FROM clusters),
hh AS (SELECT trace_id, pos, asn, cluster, first_value(cluster) OVER (PARTITION BY trace_id, asn ORDER BY pos) AS fc, last_value(cluster) OVER (PARTITION BY trace_id, asn ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS lc FROM hops),
cr0 AS (SELECT asn AS as_a, lead(asn) OVER w AS as_b, fc AS u, cluster AS egress, lead(cluster) OVER w AS ingress, lead(lc) OVER w AS z FROM hh WINDOW w AS (PARTITION BY trace_id ORDER BY pos)),
cr AS (SELECT DISTINCT c.as_a, c.as_b, c.u, c.egress, c.ingress, c.z, b.latency_ms AS latency FROM cr0 c JOIN bylat b ON b.u = c.egress AND b.v = c.ingress WHERE c.as_b IS NOT NULL AND c.as_a <> c.as_b),
kn AS (SELECT DISTINCT as_a, as_b, egress AS e, ingress AS i, latency FROM cr),
op AS (SELECT c.*, k.e, k.i, d1.ms AS d1, d1.ms + k.latency + d2.ms AS t FROM cr c JOIN kn k ON k.as_a = c.as_a AND k.as_b = c.as_b JOIN ind d1 ON d1.v = c.u AND d1.w = k.e JOIN ind d2 ON d2.v = k.i AND d2.w = c.z),
be AS (SELECT as_a, as_b, egress, min({{'d': d1, 'e': e, 'i': i, 't': t}}) AS early, min({{'t': t, 'e': e, 'i': i, 'd': d1}}) AS joint FROM op GROUP BY as_a, as_b, u, egress, ingress, z)
SELECT as_a AS a, as_b AS b, count(*) FILTER (WHERE egress = joint.e) AS late, count(*) FILTER (WHERE egress = early.e) AS early FROM be WHERE early.e <> joint.e AND joint.d - early.d >= 1.0 AND early.t - joint.t >= 1.0 GROUP BY as_a, as_b HAVING count(*) >= 2 AND count(*) FILTER (WHERE egress = joint.e) >= count(*) FILTER (WHERE egress = early.e) + 1"""


def merged(relationships: str) -> str:
    """How often inferred and merged relationships are the planted ones; relationships: the query over ashops after its head."""
    return f"""{WORLD}, {AS_HOPS}, own AS ({relationships}), real AS (SELECT a, b, kind FROM adj UNION ALL SELECT b, a, CASE kind WHEN 'provider' THEN 'customer' ELSE kind END FROM adj),
mg AS (SELECT coalesce(o.a, g.a) AS a, coalesce(o.b, g.b) AS b, coalesce(g.kind, o.kind) AS kind FROM own o FULL JOIN (SELECT * FROM real WHERE a < 6 AND b < 6) g ON o.a = g.a AND o.b = g.b)
SELECT 'inferred' AS how, count(*) AS n, round(avg((o.kind = r.kind)::INT), 6) AS same FROM own o JOIN real r USING (a, b) UNION ALL SELECT 'merged', count(*), round(avg((m.kind = r.kind)::INT), 6) FROM mg m JOIN real r USING (a, b)"""


# ---- splices --------------------------------------------------------------------------------------

#: ix: every hop with the ASes and RTT halves before and behind it.
_INDEXED = """ix0 AS (SELECT *, (lag(asn) OVER w IS DISTINCT FROM asn)::INT AS new, lag(asn) OVER w AS before, lead(asn) OVER w AS after, last_value(rtt) OVER (PARTITION BY trace_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS fin FROM hops WINDOW w AS (PARTITION BY trace_id ORDER BY pos)),
ix1 AS (SELECT *, sum(new) OVER (PARTITION BY trace_id ORDER BY pos) AS n_out, sum(new) OVER (PARTITION BY trace_id) AS total, last_value(CASE WHEN new = 1 THEN before END IGNORE NULLS) OVER (PARTITION BY trace_id ORDER BY pos) AS prev_as, last_value(CASE WHEN after <> asn THEN after END IGNORE NULLS) OVER (PARTITION BY trace_id ORDER BY pos DESC) AS nx FROM ix0),
ix AS (SELECT trace_id, src, dst, pos, cluster, asn, own, n_out::INT AS n_out, (total - n_out + 1)::INT AS n_in, rtt / 2 AS ms_out, (fin - rtt) / 2 AS ms_in, prev_as, CASE WHEN n_out < total THEN nx END AS next_as, first_value(asn) OVER (PARTITION BY trace_id ORDER BY pos) AS home, min(CASE WHEN n_out = 2 THEN asn END) OVER (PARTITION BY trace_id) AS first_as FROM ix1)"""


def splices(pairs: str, name: str, improved: bool = False) -> str:
    """name(src, dst, as_path, path, n_as, latency_ms) of the pairs that splice; improved needs tri and pref."""
    out, into = ("src, cluster, asn, prev_as, home, first_as", "dst, cluster, next_as") if improved else ("src, cluster, asn", "dst, cluster")
    known = "AND (o.prev_as IS NULL OR i.next_as IS NULL OR (o.prev_as <> i.next_as AND EXISTS (SELECT 1 FROM tri t WHERE t.a1 = o.prev_as AND t.a2 = o.asn AND t.a3 = i.next_as)))" if improved else ""
    score = f"""{name}_c AS (SELECT DISTINCT src, dst, n_as, home, first_as FROM {name}_m), {name}_s AS (SELECT x.src, x.dst, x.n_as, x.first_as, sum(CASE WHEN p.better = x.first_as THEN -1 ELSE 1 END)::INT AS s FROM {name}_c x JOIN {name}_c y ON x.src = y.src AND x.dst = y.dst AND x.n_as = y.n_as AND x.home = y.home AND x.first_as <> y.first_as JOIN pref p ON p.a1 = x.home AND ((p.better = x.first_as AND p.worse = y.first_as) OR (p.worse = x.first_as AND p.better = y.first_as)) GROUP BY ALL),""" if improved else ""
    ranked = f"(SELECT m.*, coalesce(s.s, 0) AS s FROM {name}_m m LEFT JOIN {name}_s s ON s.src = m.src AND s.dst = m.dst AND s.n_as = m.n_as AND s.first_as = m.first_as)" if improved else f"(SELECT *, 0 AS s FROM {name}_m)"
    return f"""{name}_p AS (SELECT DISTINCT src, dst FROM ({pairs})), {name}_o AS (SELECT {out}, min({{'n': n_out, 'ms': ms_out, 'pos': pos, 'id': trace_id}}) AS o FROM ix WHERE own GROUP BY {out}), {name}_i AS (SELECT {into}, min({{'n': n_in, 'ms': ms_in, 'pos': pos, 'id': trace_id}}) AS i FROM ix WHERE NOT own GROUP BY {into}),
{name}_m AS (SELECT p.src, p.dst, o.o.n + i.i.n - 1 AS n_as, greatest(o.o.ms, 0.0) + greatest(i.i.ms, 0.0) AS ms, o.o.pos AS op, i.i.pos AS ip, o.o.id AS ot, i.i.id AS it{", o.home, o.first_as" if improved else ""} FROM {name}_p p JOIN {name}_o o ON o.src = p.src JOIN {name}_i i ON i.dst = p.dst AND i.cluster = o.cluster {known}),
{score} {name}_b AS (SELECT src, dst, min({{'n': n_as, 's': s, 'ms': ms, 'op': op, 'ip': ip, 'ot': ot, 'it': it}}) AS b FROM {ranked} GROUP BY src, dst),
{name}_h AS (SELECT x.src, x.dst, x.b, h.cluster, h.asn, h.own::INT AS half, h.pos FROM {name}_b x JOIN hops h ON (h.trace_id = x.b.ot AND h.pos <= x.b.op) OR (h.trace_id = x.b.it AND h.pos > x.b.ip)),
{name}_l AS (SELECT *, lag(asn) OVER (PARTITION BY src, dst ORDER BY half DESC, pos) AS before FROM {name}_h),
{name} AS (SELECT src, dst, list(cluster ORDER BY half DESC, pos) AS path, list(asn ORDER BY half DESC, pos) FILTER (WHERE before IS DISTINCT FROM asn) AS as_path, any_value(b.n) AS n_as, round(any_value(b.ms), 6) AS latency_ms FROM {name}_l GROUP BY src, dst)"""


_SPLICE_OUT = "SELECT src, dst, array_to_string(as_path, '-') AS as_path, n_as, latency_ms FROM sp"
SPLICE = f"{WORLD}, {_INDEXED}, {splices('SELECT * FROM valid', 'sp')} {_SPLICE_OUT}"
SPLICE_BACK = f"{WORLD}, {_INDEXED}, {splices('SELECT * FROM valid', 'sp')}, {splices('SELECT dst AS src, src AS dst FROM valid', 'bk')}, {TRUTH}"
SPLICE_LATENCY = f"{SPLICE_BACK}, e AS (SELECT t.src, t.dst, t.ms + t.back_ms AS real_ms, f.latency_ms AS f, b.latency_ms AS b, f.latency_ms + b.latency_ms AS s FROM truth t LEFT JOIN sp f ON f.src = t.src AND f.dst = t.dst LEFT JOIN bk b ON b.src = t.dst AND b.dst = t.src) SELECT src, dst, round(real_ms, 6) AS real_ms, round(s, 6) AS splice_ms, round(f, 6) AS splice_fwd_ms, round(b, 6) AS splice_back_ms, round(abs(s - real_ms), 6) AS error FROM e"
SPLICE_LOSS = f"{WORLD}, {_INDEXED}, {STEPS}, {LOSS}, {splices('SELECT * FROM valid', 'sp')}, sl AS (SELECT src, dst, unnest(path[:-2]) AS u, unnest(path[2:]) AS v FROM sp WHERE len(path) > 1) SELECT src, dst, round(1 - exp(sum(ln(1 - coalesce(loss, 0)))), 6) AS loss FROM sl LEFT JOIN loss USING (u, v) GROUP BY src, dst"


#: dist(a, d, dist): hops between ASes, breadth first.
DISTANCE = "dist0(a, d, dist) AS (SELECT DISTINCT a, a, 0 FROM adjacency UNION SELECT x.a, y.d, y.dist + 1 FROM dist0 y JOIN adjacency x ON x.b = y.a WHERE y.dist < 8), dist AS (SELECT a, d, min(dist) AS dist FROM dist0 GROUP BY a, d)"


def improved(triples: str, preferences: str) -> str:
    """The improved splices; triples: the expressions that end in tri, preferences: the query over ashops, adjacency and dist."""
    return f"{WORLD}, {_INDEXED}, {AS_HOPS}, {ADJACENT}, {triples}, pref AS ({preferences}), {splices('SELECT * FROM valid', 'sp', True)} {_SPLICE_OUT}"


# ---- the base predictor's labels --------------------------------------------------------------------


def labels(late: bool = True, name: str = "lb", rounds: int = 26, plain: bool = False) -> str:
    """name(dst, node, l): the best label of every (layer, cluster) towards every cluster, from the best ones of its neighbours.

    plain: no layers, classes or checks.

    Costs only grow along a route, so rounds of best responses end in the one solution that a search by cost finds.
    """
    us, step = "CAST(round(latency_ms * 1000) AS BIGINT)", f"CASE WHEN l.as_u = l.as_v THEN 0 WHEN {late} AND (least(l.as_u, l.as_v), greatest(l.as_u, l.as_v)) IN ({_LATE}) THEN 1 ELSE 2 END"
    up = 1 << 32
    edges = f"SELECT u + x.a * {up} AS v, v + x.b * {up} AS w, as_u AS av, as_v AS aw, us, step, CASE said WHEN 'provider' THEN 2 WHEN 'peer' THEN 1 ELSE 0 END AS ecls FROM {name}_l JOIN (VALUES ('inside', 1, 1), ('inside', 0, 0), ('provider', 1, 1), ('customer', 0, 0), ('peer', 1, 0)) x(s, a, b) ON x.s = said UNION ALL SELECT cluster + {up}, cluster, asn, asn, 0, 0, 0 FROM clusters"
    if plain:
        edges = f"SELECT u AS v, v AS w, as_u AS av, as_v AS aw, us, step, 0 AS ecls FROM {name}_l"
    return f"""{name}_r AS (SELECT a, b, kind FROM adj UNION ALL SELECT b, a, CASE kind WHEN 'provider' THEN 'customer' ELSE kind END FROM adj),
{name}_l AS (SELECT l.u, l.v, l.as_u, l.as_v, min({us}) AS us, any_value({step}) AS step, any_value(CASE WHEN l.as_u = l.as_v THEN 'inside' ELSE r.kind END) AS said FROM plinks l LEFT JOIN {name}_r r ON r.a = l.as_v AND r.b = l.as_u GROUP BY ALL),
{name}_e AS ({edges}),
{name}_it(it, dst, node, l) AS (SELECT 0, cluster, cluster, {{'cls': 0, 'hops': 0, 'exit': 0::BIGINT, 'pend': 0, 'lat': 0::BIGINT, 'len': 1, 'path': [cluster], 'nx': NULL::INT, 'ases': [asn]}} FROM clusters UNION ALL
 SELECT it + 1, dst, node, min(l) FROM (SELECT it, dst, node, l FROM {name}_it WHERE dst = node UNION ALL
  SELECT r.it, r.dst, e.v, {{'cls': greatest(r.l.cls, e.ecls), 'hops': CASE e.step WHEN 2 THEN r.l.hops + r.l.pend + 1 ELSE r.l.hops END, 'exit': CASE e.step WHEN 2 THEN 0 ELSE r.l.exit + e.us END, 'pend': CASE e.step WHEN 0 THEN r.l.pend WHEN 1 THEN r.l.pend + 1 ELSE 0 END, 'lat': r.l.lat + e.us, 'len': r.l.len + 1, 'path': list_prepend(e.v, r.l.path), 'nx': CASE e.step WHEN 0 THEN r.l.nx ELSE e.aw END, 'ases': CASE e.step WHEN 0 THEN r.l.ases ELSE list_prepend(e.av, r.l.ases) END}}
  FROM {name}_it r JOIN {name}_e e ON e.w = r.node WHERE e.v <> r.dst AND ({"true" if plain else "e.step = 0 OR NOT list_contains(r.l.ases, e.av)"})) o WHERE it < {rounds} GROUP BY it, dst, node),
{name} AS (SELECT dst, node, l FROM {name}_it WHERE it = {rounds})"""


BASE = f"{HEAD}, {labels()} SELECT dst, node, l.cls AS cls, l.hops AS hops, l.exit AS exit_us, l.pend AS pending, l.lat AS latency_us, l.nx AS next_as FROM lb"
LATE_LABELS = f"{HEAD}, {labels()}, {labels(False, 'eb')} SELECT dst, node, l.hops AS hops, l.exit AS exit_us, l.pend AS pending FROM lb EXCEPT ALL SELECT dst, node, l.hops, l.exit, l.pend FROM eb"
WALK = f"{HEAD}, {PAIRS}, {labels(False, plain=True)} SELECT v.src, v.dst, lb.l.len AS clusters FROM valid v JOIN lb ON lb.dst = v.dst AND lb.node = v.src"
PHASES = f"{HEAD}, {labels()} SELECT l.cls AS cls, l.hops AS hops, count(*) AS nodes FROM lb GROUP BY ALL"
EARLY_STOP = f"{HEAD}, {PAIRS}, {labels()}, f AS (SELECT v.src, v.dst, min(lb.l.hops) AS hops FROM valid v JOIN lb ON lb.dst = v.dst AND lb.node % {1 << 32} = v.src GROUP BY ALL), m AS (SELECT dst, max(hops) AS level FROM f GROUP BY dst) SELECT level, count(*) AS destinations FROM m GROUP BY level"
