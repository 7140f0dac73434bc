"""Scores against plain zstandard calls, the bounded sample, and odd rows."""

from __future__ import annotations

import math

import zstandard
from pyspark.sql import functions as F

from routeatlas.llm import quality


def by_hand(model: quality.CompressionModel, text: str | None) -> float:
    def size(raw: bytes, known: bytes) -> int:
        d = zstandard.ZstdCompressionDict(known, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        c = zstandard.ZstdCompressor(level=quality.LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False)
        return sum(len(c.compress(raw[i : i + quality.BLOCK_BYTES])) for i in range(0, len(raw), quality.BLOCK_BYTES))

    raw = (text or "").encode()
    x = (size(raw, model.bad) - size(raw, model.good)) / (size(raw, model.bad) + size(raw, model.good)) if raw else 0.0
    return 1 / (1 + math.exp(-min(30, max(-30, model.slope * x + model.offset))))


def test_scores_by_hand(spark, tiny):
    docs, labels = (spark.read.parquet(f"{tiny}/{t}.parquet") for t in ("documents", "labels"))
    learn = quality.id_remainder("doc_id", 3) != 1
    model = quality.fit(docs, labels, learn=learn)
    assert model.good and len(model.good) == len(model.bad)
    taught = {r["doc_id"]: r["quality"] for r in labels.where(learn).collect()}
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    for y, known in ((1, model.good), (0, model.bad)):
        own = [texts[i].encode() for i, q in taught.items() if q == y and i in texts]
        assert any(known[:64] in t for t in own), "a dictionary starts with a piece of a text of its own class"
    odd = ["", None, "x", "é" * 3000, texts[0] * 40]
    assert all(abs(a - by_hand(model, t)) < 1e-9 for a, t in zip(model.scores([*odd, *list(texts.values())[:60]]), [*odd, *list(texts.values())[:60]], strict=True))


def test_labels_held_out_never_teach(spark):
    rows = [(i, ("good words of prose " if i % 2 else "zz9 junk qq ") * 20) for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "1 as y", "'z' as id")
    labels = spark.createDataFrame([(i, i % 2) for i in range(200)], "doc_id bigint, quality int")
    flipped = labels.withColumn("quality", F.when(quality.id_remainder("doc_id", 3) == 1, 1 - F.col("quality")).otherwise(F.col("quality")))
    learn = quality.id_remainder("doc_id", 3) != 1
    assert quality.fit(docs, labels, learn) == quality.fit(docs, flipped, learn)
    model = quality.fit(docs, labels, learn, rows_per_class=30)
    good, bad = model.scores([rows[1][1], rows[0][1]])
    assert good > 0.9 and bad < 0.1


def test_ties_repeats_and_long_texts(spark):
    rows = [(1, "a b c " * 100_000), (1, "a b c " * 100_000), (2, "x y z"), (2, "other text of two"), (3, ""), (4, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(1, 1), (1, 1), (2, 0), (3, 1), (4, 0)], "doc_id bigint, quality int")
    model = quality.fit(docs, labels)
    s = [r[0] for r in docs.select(quality.score(model, F.col("text"))).collect()]
    assert s[0] == s[1] > 0.5 > s[2] and s[4] == s[5]
    one = labels.where("quality = 1")
    assert quality.fit(docs, one).scores(["a", None]).tolist() == [0.5, 0.5] and quality.fit(docs, labels.where("false")).scores(["a"]).tolist() == [0.5]
