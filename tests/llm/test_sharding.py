"""Many shards, ties, and the laws of shard and slot."""

from __future__ import annotations

from pyspark.sql import functions as F

from routeatlas.llm import sharding


def test_many_shards_stay_even(spark):
    docs = spark.range(6000).selectExpr("id as doc_id", "concat('text ', id * 7919 % 10007) as text", "cast(id % 3 as string) as lang", "if(id % 3 = 0, 'hot', concat('s', id % 50)) as source", "1 as node", "2 as shard")
    got = sharding.shard(docs, 500).toPandas()
    sizes = got.groupby("shard")["size"].sum()
    assert len(got) == 6000 and got["shard"].between(0, 499).all() and len(sizes) > 490 and sizes.max() < 2 * sizes.mean()
    assert all(sorted(g) == list(range(len(g))) for _, g in got.groupby("shard")["slot"])


def test_cuts_are_weighted_medians(spark):
    """One dimension by hand: the cut between the halves' weights."""
    rows = [(i, 10 + i % 5, i / 100) for i in range(100)]
    cloud = spark.createDataFrame(rows, "k int, bytes bigint, x double")
    for shards in (2, 3, 5):
        tree = sharding.grow(cloud, shards, ("x",))
        at = {r["k"]: r["s"] for r in cloud.select("k", tree.shard(("x",)).alias("s")).collect()}
        assert [at[k] for k in range(100)] == sorted(at.values()) and set(at.values()) == set(range(shards))
        weight = [sum(b for k, b, _ in rows if at[k] == s) for s in range(shards)]
        assert max(weight) - min(weight) <= 30


def test_one_group_and_no_rows(spark):
    docs = spark.createDataFrame([(i, "same", "en", "a") for i in range(50)], "doc_id bigint, text string, lang string, source string")
    got = sharding.shard(docs, 4).select("shard", "slot").toPandas()
    assert got["shard"].nunique() == 1 and sorted(got["slot"]) == list(range(50))
    assert sharding.shard(docs.where("false"), None, target_bytes=10).count() == 0
    assert sharding.shard(docs, None, target_bytes=1 << 40).agg(F.max("shard")).first()[0] == 0
