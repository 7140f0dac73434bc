"""The two hashes of a line and of a document don't follow from each other."""

from __future__ import annotations

from pyspark.sql import functions as F

from routeatlas.llm import lines


def test_the_second_hash_is_no_function_of_the_first(spark):
    h, g = lines.two_hashes("t")
    df = spark.range(500).select(F.concat(F.lit("line "), F.col("id")).alias("t"), F.col("id").alias("doc_id"), F.lit("x").alias("text")).select("*", h.alias("h"), g.alias("g"))
    from_h = df.select(F.xxhash64(F.col("h")), *[F.expr(f"xxhash64(h, {s})") for s in (3, 7)], "g")
    assert from_h.where(" or ".join(f"`{c}` = g" for c in from_h.columns[:-1])).count() == 0 and df.where("h = g").count() == 0
    # Spark chains hashes: with the constant last, the second would be a hash of the first
    assert df.where("xxhash64(t, 7) = g").count() == 0
    d, e = lines.document_keys("doc_id", "text")
    assert df.select(d.alias("d"), e.alias("e")).distinct().count() == 500


def test_very_long_and_odd_texts(spark):
    rows = [(i, "same line\n" + "x" * (300_000 if i == 3 else 1)) for i in range(12)] + [(12, None), (13, "\n" * 5000), (14, "\u2003same line"), (15, " SAME LINE\t")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "1 as d", "2 as pos")
    out = lines.apply_bitmaps(df, lines.keep_bitmaps(df, 10)).select("doc_id", lines.kept_text(F.col("text"), F.col("__bitmap")).alias("k")).select("doc_id", "k.*").collect()
    got = {r["doc_id"]: (r["n_lines"], r["n_dropped"]) for r in out}
    # 11 documents end in one x: that line goes, too
    assert all(got[i] == (2, 1 if i == 3 else 2) for i in range(12)) and got[12] == (1, 0) and got[13] == (5001, 0) and got[14] == (1, 0) and got[15] == (1, 1)
