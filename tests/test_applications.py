"""Choices of relays and detours."""

from types import SimpleNamespace

from routeatlas.apps import choose
from routeatlas.plans.predict import Atlas
from routeatlas.queries import evaluation


def test_failure_cases_without_a_predicted_via_count(spark):
    cases = spark.createDataFrame([(1, 9, 0), (2, 9, 0), (3, 8, 0)], "src int, dst int, round int")
    vias = spark.createDataFrame([(1, 9, 2), (1, 9, 3), (2, 9, 1), (2, 9, 3)], "src int, dst int, via int")
    lost = spark.createDataFrame([(1, 9, 0), (2, 9, 0), (3, 8, 0), (1, 2, 0)], "src int, dst int, round int")
    up = choose.detour_tries(cases, vias, lost)
    assert sorted((r["src"], r["via"] or 0, r["works"]) for r in up.collect()) == [(1, 2, False), (1, 3, True), (2, 1, False), (2, 3, True), (3, 0, False)]
    ranked = spark.createDataFrame([(1, 9, 1, 3)], "src int, dst int, k int, via int")
    (row,) = choose.recover(ranked, up, 1).collect()
    assert (row["cases"], row["unreachable"]) == (3, 0.666667)
    (row,) = choose.monitored(up).collect()
    assert (row["cases"], row["unreachable"]) == (3, 0.333333)


def test_detours_ask_every_cluster_by_way_of_every_other_source(spark, tiny, monkeypatch):
    """70 clusters in a row of routes that are all known: each is a destination, each source a via of the others."""
    n = 70
    clusters = spark.createDataFrame([(i, i) for i in range(n)], "cluster bigint, asn int")
    pairs = spark.createDataFrame([(i, 69, "validate") for i in range(36)], "src bigint, dst bigint, use string")
    way = lambda p: p.selectExpr("src", "dst", "array(src, dst) AS path", "array(src, dst) AS as_path")
    monkeypatch.setattr(evaluation.predict, "route", lambda atlas, p, policy: way(p))
    monkeypatch.setattr(evaluation.planted, "truth", lambda spark, world, p: way(p))
    c = SimpleNamespace(spark=spark, sf_dir=tiny, clusters=clusters, pairs=pairs, world=None, atlas=Atlas(None, clusters), _pred={})
    ranked, rand, _ = evaluation._detours(c)
    ends = {(r["src"], r["dst"]) for r in ranked.select("src", "dst").distinct().collect()}
    assert ends == {(s, t) for s in range(35) for t in range(n) if s != t}
    for got in (ranked, rand):
        assert {r[0] for r in got.select("via").distinct().collect()} <= set(range(35))
        assert got.count() == 5 * len(ends)


LEG = "src int, dst int, latency_ms double, loss double"


def test_relays_without_a_prediction_come_last(spark):
    calls = spark.createDataFrame([(0, 1, 2), (1, 2, 1)], "call_id int, src int, dst int")
    hosts = spark.createDataFrame([(h,) for h in (1, 2, 3, 4, 5)], "host int")
    legs = [(1, 3, None, None), (3, 2, 1.0, 0.0), (1, 4, 50.0, 0.1), (4, 2, 50.0, 0.0), (1, 5, 20.0, 0.2), (5, 2, 20.0, None), (2, 3, None, None), (3, 1, None, None), (2, 4, 1.0, 0.0), (4, 1, None, None)]
    cands = choose.relay_candidates(calls, hosts, spark.createDataFrame(legs, LEG))
    got = {(r["call_id"], r["relay"]): (r["loss"], r["latency_ms"]) for r in cands.collect()}
    assert got[0, 3] == (None, None) and got[1, 4] == (None, None) and got[0, 5][0] is not None
    pick = lambda df, i=0: {r["call_id"]: r["relay"] for r in df.collect()}[i]
    assert pick(choose.relay_two_stage(cands)) == 5 and pick(choose.relay_two_stage(cands, 1)) == 4
    assert pick(choose.relay_by(cands, "near_src")) == 5 and pick(choose.relay_by(cands, "best")) == 4
    assert pick(choose.relay_two_stage(cands), 1) == 3  # none is predicted: the least id
