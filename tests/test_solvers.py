from __future__ import annotations

from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from routeatlas.plans import broadcast, expand, predict, relational
from routeatlas.plans.policy import BASE, PLAIN, PRESETS, Policy
from routeatlas.plans.relational import PolicyData
from tests.reference_solver import shortest

LINK = "u bigint, v bigint, as_u int, as_v int, latency_ms double"


def both(links):
    return links + [(v, u, b, a, ms) for u, v, a, b, ms in links]


def solve(spark, links, rel, policy, dsts, late=None, **data):
    ln = spark.createDataFrame(links, LINK)
    r = spark.createDataFrame(rel + [(b, a, {"provider": "customer", "customer": "provider"}.get(k, k)) for a, b, k in rel], "a int, b int, kind string") if rel else None
    lt = spark.createDataFrame(late, "a int, b int") if late else None
    pd = PolicyData(late=lt, relationships=r, **data)
    edges = expand.up_down(ln, r, policy, lt)
    ds = spark.createDataFrame(dsts, "dst bigint, prefix bigint, das int")
    out = {}
    for name, how in (("broadcast", broadcast), ("relational", relational)):
        rows = how.solve(edges, ds, policy, pd).collect()
        out[name] = {(x["dst"], x["node"]): (x["cls"], x["hops"], x["worse"], x["exit_us"], x["pending"], x["latency_us"], tuple(x["as_path"]), tuple(x["path"])) for x in rows}
    assert out["broadcast"] == out["relational"]
    return out["broadcast"], [tuple(e) for e in edges.select("v", "w", "as_v", "as_w", "us", "kind", "ecls").collect()]


def up(c):
    return expand.LAYER + c


def test_customer_routes_first(spark):
    # 4 is nearer to D in AS hops but only as a provider of 2; the peer 3 of 2 has a customer route
    links = both([(1, 2, 1, 2, 1.0), (2, 3, 2, 3, 1.0), (3, 5, 3, 5, 1.0), (5, 9, 5, 9, 1.0), (2, 4, 2, 4, 1.0), (4, 9, 4, 9, 1.0)])
    rel = [(2, 1, "provider"), (2, 3, "peer"), (3, 5, "provider"), (5, 9, "provider"), (4, 2, "provider"), (4, 9, "provider")]
    got, edges = solve(spark, links, rel, replace(BASE, late_exit=False), [(9, None, 9)])
    assert got[9, up(2)][6] == (2, 3, 5, 9)
    assert got[9, up(2)][0] == 1
    assert {n: c for (_, n), (*c, _, _) in ((k, (v[0], v[1], v[3], v[4], 0, 0)) for k, v in got.items())} == {n: list(c) for n, c in shortest(edges, 9).items()}


def test_checks_choose_the_route(spark):
    links = both([(1, 5, 1, 5, 1.0), (5, 4, 5, 4, 1.0), (1, 7, 1, 7, 1.0), (7, 4, 7, 4, 1.0), (1, 2, 1, 2, 1.0), (2, 3, 2, 3, 1.0), (3, 4, 3, 4, 1.0), (5, 3, 5, 3, 1.0)])
    tri = [(1, 7, 4), (1, 2, 3), (2, 3, 4), (1, 5, 3), (5, 3, 4)]
    tables = {
        "triples": spark.createDataFrame(tri + [t[::-1] for t in tri], "a1 int, a2 int, a3 int"),
        "preferences": spark.createDataFrame([(1, 2, 5)], "a1 int, better int, worse int"),
        "providers": spark.createDataFrame([(4, 5), (4, 3)], "asn int, provider int"),
        "degrees": spark.createDataFrame([(i, 9) for i in range(1, 8)], "asn int, degree bigint"),
    }
    full = Policy(planes=False, triple_min_degree=0, providers="as", late_exit=False)
    path = lambda pol: solve(spark, links, None, pol, [(4, None, 4)], **tables)[0][4, 1][6]
    assert path(full) == (1, 2, 3, 4)
    assert path(replace(full, prefer="none")) in {(1, 2, 3, 4), (1, 5, 3, 4)}
    assert path(replace(full, providers="none")) == (1, 7, 4)
    assert path(replace(full, export="none")) == (1, 5, 4)


@pytest.mark.parametrize("k", [1, 2])
def test_late_exit_adds_pending(spark, k):
    chain = [(i, i + 1, i, i + 1, 2.0) for i in range(1, k + 3)]
    late = [(i, i + 1) for i in range(2, 2 + k)] + [(i + 1, i) for i in range(2, 2 + k)]
    got, edges = solve(spark, both(chain), None, replace(PLAIN, late_exit=True), [(k + 3, None, k + 3)], late=late)
    ref = shortest(edges, k + 3)
    assert got[k + 3, 1][1] == k + 2  # the crossing out of the late run counts k + 1
    assert {n: (v[0], v[1], v[3], v[4]) for (_, n), v in got.items()} == ref


def test_ties_unreachable_and_same_as(spark):
    links = both([(1, 2, 1, 1, 3.0), (2, 3, 1, 2, 1.0), (1, 4, 1, 2, 1.0), (8, 9, 8, 9, 1.0)])
    got, _ = solve(spark, links, None, PLAIN, [(3, None, 2), (1, None, 1)])
    assert (3, 8) not in got
    assert got[1, 1][1] == 0 and got[1, 2][1] == 0 and got[1, 2][3] == 3000


def test_valley_free_everywhere(spark, tiny):
    from routeatlas.queries.evaluation import _base

    data, dsts, ln = _base(spark, tiny)
    edges = expand.up_down(ln, data.relationships, BASE, data.late)
    lab = broadcast.solve(edges, dsts.where("das < 3"), BASE, data)
    turns = lab.select(F.size(F.filter(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path")), lambda a, b: a < b), lambda x: x)).alias("n"), F.transform("path", lambda x: F.floor(x / expand.LAYER)).alias("layers"))
    # once down, never up again
    bad = turns.where(F.exists(F.zip_with(F.slice("layers", 1, F.size("layers") - 1), F.slice("layers", 2, F.size("layers")), lambda a, b: a < b), lambda x: x))
    assert bad.count() == 0


def test_solvers_agree_with_all_checks(spark, tiny):
    from routeatlas.experiments import context

    c = context(spark, tiny)
    some = c.validation.select("dst").distinct().orderBy("dst").limit(4)
    for name in ("full",):
        a = predict.labels(c.atlas, some, PRESETS[name], "broadcast").select("dst", "node", "hops", "exit_us", "latency_us", "path")
        b = predict.labels(c.atlas, some, PRESETS[name], "relational").select("dst", "node", "hops", "exit_us", "latency_us", "path")
        assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def test_ablation_order(spark, tiny):
    from routeatlas.experiments import context
    from routeatlas.metrics.paths import accuracy

    c = context(spark, tiny)
    rate = {p: accuracy(c.predicted(p), c.truth).first()["exact"] for p in PRESETS}
    assert rate["base"] < rate["triples"] < rate["full"]


def test_relational_labels_cover_every_destination(spark, tiny):
    from routeatlas.catalogue import QUERIES
    from routeatlas.functions.lineage import written

    one, two = (written(QUERIES[q](spark, tiny)) for q in ("base_labels_relational", "base_labels_w3"))
    assert one.count() == two.count() > 0 and one.exceptAll(two).isEmpty()
