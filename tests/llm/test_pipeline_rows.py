"""Rows with shared or missing ids in the near-duplicate stage."""

import corpus_pipeline as cp


def test_clean_texts_survive_shared_and_null_ids(spark, tiny):
    a, b, c = (" ".join(f"{x}{i}" for i in range(60)) for x in "abc")
    rows = [(1, a), (7, a + " end"), (7, b), (8, c), (8, c), (9, None), (9, "one more text"), (None, "first without id"), (None, "second without id"), (None, "second without id")]
    got = cp.one_of_each_group(spark, spark.createDataFrame(rows, "doc_id bigint, text string"), tiny).collect()
    want = [(1, a), (7, b), (8, c), (9, None), (9, "one more text"), (None, "first without id"), (None, "second without id")]
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))
