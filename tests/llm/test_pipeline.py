from __future__ import annotations

from pyspark.sql import functions as F

import corpus_pipeline as cp
from routeatlas.functions.lineage import written
from routeatlas.llm import decontaminate
from tests.llm.test_operators import ROWS, brute, docs, none  # noqa: F401


def test_stages_follow_their_operators(spark, tiny):
    rows = written(spark.read.parquet(f"{tiny}/documents.parquet"))
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{tiny}/labels.parquet").collect()}
    good = written(cp.keep_good(spark, rows, tiny))
    left = {r[0] for r in good.select("doc_id").collect()}
    assert sum((i in left) == bool(q) for i, q in labels.items()) > 0.9 * len(labels)
    one = written(cp.one_of_each_group(spark, good, tiny))
    comp = brute([(r["doc_id"], r["text"]) for r in good.collect()], 5)
    assert {r[0] for r in one.select("doc_id").collect()} == {i for i, (c, _) in comp.items() if c == i}
    clean = written(cp.without_benchmark(spark, one, tiny))
    items = [tuple(r) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").select("item_id", "text").collect()]
    got = one.collect()
    said = decontaminate.by_hand([r["text"] for r in got], items)
    assert {r[0] for r in clean.select("doc_id").collect()} == {r["doc_id"] for r, s in zip(got, said, strict=True) if not s[4]}
    mixed = written(cp.to_target_weights(spark, clean, tiny))
    assert all(x.columns == rows.columns for x in (good, one, clean, mixed))
    out = cp.into_shards(spark, mixed, tiny)
    assert out.count() == mixed.count() and out.groupBy("shard", "slot").count().where("count > 1").count() == 0


def test_stages_bear_odd_rows(spark, tiny, docs, none):  # noqa: F811
    for name, stage in cp.STAGES:
        out = stage(spark, docs.withColumn("hit", F.lit(1)), tiny)
        assert out.count() <= 3 * len(ROWS), name
        assert stage(spark, none, tiny).count() == 0, name
