from __future__ import annotations

import duckdb
import pytest
from pyspark.sql import functions as F

from routeatlas.functions.models import call_score, throughput
from routeatlas.operators import asgraph, delta, prefix
from routeatlas.operators.components import connected_components
from routeatlas.operators.traces import as_hops, as_paths, normalise, valid
from routeatlas.sources import formats

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
HOP = "trace_id bigint, pos int, cluster bigint, asn int, rtt double, src bigint, dst bigint, plane string"


def hops(spark, *traces):
    return spark.createDataFrame([(t, i + 1, c, a, float(i), 0, trace[-1][0], "TO_DST") for t, trace in enumerate(traces) for i, (c, a) in enumerate(trace)], HOP)


def ap(spark, *paths):
    return spark.createDataFrame([(t, i + 1, a, 0) for t, p in enumerate(paths) for i, a in enumerate(p)], "trace_id bigint, apos int, asn int, prefix bigint")


def test_normalise_and_validity(spark):
    h = hops(spark, [(1, 1), (1, 1), (2, 1), (3, 2)], [(1, 1), (4, 2), (5, 1)])
    assert [r["cluster"] for r in normalise(h).where("trace_id = 0").orderBy("pos").collect()] == [1, 2, 3]
    assert {r[0] for r in valid(h).select("trace_id").distinct().collect()} == {0}
    assert {r["trace_id"]: r["as_path"] for r in as_paths(h).collect()} == {0: [1, 2], 1: [1, 2, 1]}


def test_unmapped_hops(spark):
    h = spark.createDataFrame([(0, 1, 1, 7), (0, 2, 2, None), (0, 3, 3, 7), (0, 4, 4, None), (0, 5, 5, 8)], "trace_id int, pos int, cluster int, asn int")
    rows = as_hops(h).orderBy("apos").collect()
    assert [(r["asn"], r["gap"]) for r in rows] == [(7, False), (8, True)]


def test_triples_closed_and_providers_within_upstreams(spark):
    p = ap(spark, [1, 2, 3, 4], [5, 3, 4], [1, 2])
    t = {tuple(r) for r in asgraph.triples(p).collect()}
    assert t == {x[::-1] for x in t} and (1, 2, 3) in t
    prov = {tuple(r) for r in asgraph.providers(p).select("asn", "provider").collect()}
    assert prov == {(4, 3), (2, 1)} and prov <= {tuple(r) for r in asgraph.upstreams(p).collect()}
    # 3 is seen after 2 and 5 but never as an origin: no active check
    assert {r["asn"] for r in asgraph.strict_providers(p).collect()} == set()


def test_preferences_by_enumeration(spark):
    paths = [[1, 2, 9]] * 4 + [[1, 3, 9]] + [[4, 3, 9], [4, 2, 9]]
    got = {(r["a1"], r["better"], r["worse"]): (r["n"], r["n_rev"]) for r in asgraph.preferences(ap(spark, *paths)).collect()}
    assert got[1, 2, 3] == (4, 1)
    assert not any(k[0] == 4 for k in got)
    assert not any((a, w, b) in got for a, b, w in got)


def test_relationships_of_a_tree(spark):
    got = {(r["a"], r["b"]): r["kind"] for r in asgraph.relationships(ap(spark, *([[4, 2, 1, 3, 5]] * 3 + [[6, 2, 1, 3, 7]] * 3 + [[4, 2, 1, 8]] * 2 + [[6, 2, 1, 9]] * 2)), peer_ratio=1.0).collect()}
    assert got[2, 4] == "provider" and got[4, 2] == "customer" and got[1, 2] == "provider"


def test_delta_round_trip(spark):
    a = spark.createDataFrame([(1, 2, 0.0), (1, 3, 0.1), (2, 3, None)], "u int, v int, loss double")
    b = spark.createDataFrame([(1, 2, 0.2), (1, 3, 0.3), (4, 5, None)], "u int, v int, loss double")
    for x, y in ((a, b), (b, a), (a, a)):
        back = delta.apply(x, delta.diff(x, y, ["u", "v"]), ["u", "v"])
        assert sorted(map(str, back.collect())) == sorted(map(str, y.collect()))
    assert delta.diff(a, b, ["u", "v"], "flip").where("u = 1 and v = 3").count() == 0
    assert delta.extrapolate(10, 4, 2, 6) == 22
    assert ("triples", "delta") in delta.plan(1) and ("degrees", "full") in delta.plan(30)


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(50, 51), (60, 60), (None, 3)], "a bigint, b bigint")
    got = {r["node"]: r["component"] for r in connected_components(e).collect()}
    assert all(got[i] == 0 for i in range(21)) and got[51] == 50 and got[60] == 60


def test_prefix_forms_agree(spark):
    p = spark.createDataFrame([(0, 1, 1), (0, 8, 2), (16777216, 8, 3), (16777216, 16, 4)], "base bigint, len int, asn int")
    ips = spark.createDataFrame([(5,), (16777217,), (16900000,), (3000000000,)], "ip bigint")
    assert sorted(map(str, prefix.longest_match(ips, p).collect())) == sorted(map(str, prefix.range_match(ips, p).collect()))


def test_text_source(spark, tmp_path):
    (tmp_path / "a.txt").write_text("trace 7 from 1 to 2\n  1  r (5)  1.5 ms\n  2  *\n  3  r (6)  2.5 ms\n")
    spark.dataSource.register(formats.TracerouteSource)
    rows = spark.read.format("traceroute").load(str(tmp_path)).orderBy("pos").collect()
    assert [(r["trace_id"], r["cluster"], r["rtt"]) for r in rows] == [(7, 5, 1.5), (7, None, None), (7, 6, 2.5)]
    same = formats.explode_text(formats.render(spark.createDataFrame(rows))).orderBy("pos").collect()
    assert [(r["pos"], r["cluster"]) for r in same] == [(1, 5), (2, None), (3, 6)]


def test_models(spark):
    df = spark.createDataFrame([(100.0, 0.0), (100.0, 0.02), (100.0, 0.3), (400.0, 0.02)], "rtt double, p double").select(throughput(F.col("rtt"), F.col("p")).alias("t"), call_score(F.col("rtt"), F.col("p")).alias("s"))
    r = df.collect()
    assert abs(r[0]["t"] - 655360) < 1 and r[0]["t"] > r[1]["t"] > r[2]["t"] and r[1]["t"] > r[3]["t"]
    assert r[0]["s"] > r[1]["s"] > r[2]["s"] >= 1


FAST = ["links", "triples", "preferences", "relationships", "atlas_delta", "prefix_lookup", "loss_persistence", "jaccard_consecutive", "stream_session_outages", "op_asof_loss", "planted_links", "up_down_edges", "path_loss", "frontier_assignment"]


@pytest.mark.parametrize("name", FAST)
def test_against_sql(spark, tiny, name):
    from routeatlas.catalogue import ORACLE_SQL, QUERIES

    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    want = con.sql(ORACLE_SQL[name])
    cols = sorted(want.columns)
    w = sorted(str(tuple(float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x for x in r)) for r in want.select(*cols).fetchall())
    g = sorted(str(tuple(float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x for x in r)) for r in QUERIES[name](spark, tiny).select(*cols).collect())
    assert g == w


def test_plans(spark, tiny):
    from routeatlas.catalogue import QUERIES

    plan = QUERIES["annotated_links"](spark, tiny)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "Python" not in plan and "l_returnflag" not in plan
