"""Spark against SQL on the planted world, and searches for asked sources against searches for all."""

from __future__ import annotations

import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from routeatlas import catalogue
from routeatlas.experiments import context
from routeatlas.plans import broadcast, expand, predict, relational
from routeatlas.plans.policy import PRESETS

NAMES = ("coverage_gap", "splice_improved", "splice_loss", "late_exit_pairs", "measured_links", "stream_state_ewma", "stream_delta", "udaf_cogrouped", "udf_scalar_jitter")


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, tiny, name):
    con = duckdb.connect()
    for f in os.listdir(tiny):
        con.sql(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{tiny}/{f}'")
    want = con.sql(catalogue.ORACLE_SQL[name])
    cols = sorted(want.columns)
    norm = lambda rows: sorted((tuple(round(x, 5) if isinstance(x, float) and not math.isnan(x) else x for x in r) for r in rows), key=str)
    assert norm(map(tuple, catalogue.QUERIES[name](spark, tiny).select(*cols).collect())) == norm(want.select(*cols).fetchall())


@pytest.mark.parametrize("preset", ["asym", "full"])
def test_asked_sources_get_the_same_labels(spark, tiny, preset):
    c, policy = context(spark, tiny), PRESETS[preset]
    pairs = c.validation.orderBy("dst", "src").limit(40)
    edges = expand.up_down(c.atlas.links, c.atlas.data.relationships, policy, c.atlas.data.late)
    plain = pairs.select("dst").distinct().join(c.clusters.select(F.col("cluster").alias("dst"), F.col("asn").alias("das")), "dst").withColumn("prefix", F.lit(None).cast("long"))
    starts = F.array(predict.start_of(F.col("src"), policy, True), predict.start_of(F.col("src"), policy, False))
    asked = plain.join(pairs.groupBy("dst").agg(F.flatten(F.collect_set(starts)).alias("asked")), "dst")
    answers = []
    for how, dsts in ((broadcast, plain), (broadcast, asked), (relational, asked)):
        got = predict.pick_start(how.solve(edges, dsts, policy, c.atlas.data), pairs, policy)
        answers.append(sorted(map(tuple, got.select("src", "dst", "as_path", "path", "latency_ms", "plane_used").collect()), key=str))
    assert answers[0] == answers[1] == answers[2] and any(r[2] for r in answers[0])


def test_predictors_see_no_planted_values(spark, tiny):
    """Loss differs from the planted one by sampling, links are those of traces, and hosts that measure themselves answer both ways."""
    c = context(spark, tiny)
    assert "true_ms" not in c.hops.columns
    both = c.round_trips("full").agg(F.avg(F.col("rtt_ms").isNotNull().cast("double"))).first()[0]
    assert both > 0.9
    lossy = c.losses().where("loss > 0").count()
    assert 0 < lossy < c.losses().count()
