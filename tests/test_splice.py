"""Candidates of the improved splicing."""

from routeatlas.baselines import splice

HOP = "trace_id int, src int, dst int, pos int, cluster int, asn int, rtt double"


def trace(t, src, dst, hops):
    return [(t, src, dst, i + 1, c, a, r) for i, (c, a, r) in enumerate(hops)]


def test_a_preferred_first_as_survives_a_faster_half(spark):
    """Both halves reach the joint 50 by AS 4 in four ASes; the source's AS prefers 3, the slower one."""
    out = spark.createDataFrame(trace(0, 10, 60, [(10, 1, 0.0), (20, 2, 2.0), (40, 4, 4.0), (50, 5, 6.0)]) + trace(1, 10, 61, [(10, 1, 0.0), (30, 3, 20.0), (41, 4, 40.0), (50, 5, 60.0)]), HOP)
    into = spark.createDataFrame(trace(2, 11, 70, [(11, 8, 0.0), (50, 5, 2.0), (70, 7, 4.0)]), HOP)
    pairs = spark.createDataFrame([(10, 70)], "src int, dst int")
    triples = spark.createDataFrame([(4, 5, 7)], "a1 int, a2 int, a3 int")
    path = lambda better, worse: splice.predict(pairs, out, into, triples, spark.createDataFrame([(1, better, worse)], "a1 int, better int, worse int")).first()["as_path"]
    assert path(3, 2) == [1, 3, 4, 5, 7] and path(2, 3) == [1, 2, 4, 5, 7]


def test_exact_halves_of_a_millionth_round_up(spark, monkeypatch):
    """1 - 0.975 * 0.98 * 0.945 is 0.0970525, a little less in sums of logarithms."""
    from types import SimpleNamespace

    from routeatlas.queries import evaluation

    links = spark.createDataFrame([(1, 2, 0.025), (2, 3, 0.02), (3, 4, 0.055), (4, 5, 0.0)], "u bigint, v bigint, loss double")
    paths = spark.createDataFrame([(1, 5, [1, 2, 3, 4, 5]), (2, 3, [2, 3])], "src bigint, dst bigint, path array<bigint>")
    monkeypatch.setattr(evaluation, "context", lambda *_: SimpleNamespace(atlas=SimpleNamespace(links=links)))
    monkeypatch.setattr(evaluation, "_spliced", lambda c: paths)
    assert {r["dst"]: r["loss"] for r in evaluation.splice_loss(spark, "").collect()} == {5: 0.097053, 3: 0.02}
