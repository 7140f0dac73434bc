"""Code lengths against a plain recursive PPM, whatever the batch, and the rule for texts without letters."""

from __future__ import annotations

import math
from collections import Counter, defaultdict

import numpy as np
import pytest

from routeatlas.llm import language


def by_hand(samples: list[str], text: str, order: int = 4) -> float:
    """Bits of a text from dictionaries of all contexts, escaping to the next shorter one."""
    seen = defaultdict(Counter)
    for t in samples:
        b = b"\n" * order + t.encode()
        for i in range(order, len(b)):
            for k in range(order + 1):
                seen[b[i - k : i]][b[i]] += 1

    def bits(before: bytes, byte: int) -> float:
        got = seen.get(before)
        lower = (lambda: bits(before[1:], byte)) if before else (lambda: 8.0)
        if not got:
            return lower()
        room = got.total() + len(got)
        return math.log2(room / got[byte]) if got[byte] else math.log2(room / len(got)) + lower()

    b = b"\n" * order + text.encode()
    return sum(bits(b[i - order : i], b[i]) for i in range(order, len(b)))


def test_code_lengths_are_those_of_all_contexts():
    """A language of few texts keeps all its contexts beside one of many."""
    rng = np.random.default_rng(4)
    many = [" ".join(rng.choice(["alpha", "beta", "gamma", "é", "ß"], 60)) for _ in range(50)]
    samples = {"aa": many, "bb": ["xyxyxyz", "ü"], "cc": [""]}
    trees = language.train(samples)
    texts = ["", "xyx", "alpha beta", "zebra ß é 12\n\nxyz", many[3], "日本"]
    want = np.array([[by_hand(samples[x], t) for x in trees.languages] for t in texts])
    assert np.allclose(trees.batch([t.encode() for t in texts]), want, atol=1e-3)


def test_scores_do_not_depend_on_the_batch(monkeypatch):
    rng = np.random.default_rng(7)
    word = lambda: "".join(map(chr, rng.integers(97, 107, 6)))
    trees = language.train({x: [" ".join(word() for _ in range(40)) for _ in range(9)] for x in "abc"})
    texts = [" ".join(word() for _ in range(rng.integers(0, 6))) for _ in range(300)] + [" ".join(word() for _ in range(5000))]
    whole, score = trees.predict(texts)
    for slice_ in (1_000_000, 500):
        monkeypatch.setattr(language, "SLICE", slice_)
        for i, t in enumerate(texts):
            (name,), (s,) = trees.predict([t])
            assert name == whole[i] and s == score[i]
        again, other = trees.predict(texts[::-1])
        assert again[::-1] == whole and (other[::-1] == score).all()


def test_marks_that_are_no_letters():
    trees = language.train({"a": ["some text"]})
    assert trees.predict(["½", "²", "Ⅷ", "12 !?", "_", "", "a", "é", "日", "ª"])[0] == ["und"] * 6 + ["a"] * 4


def test_edges(spark):
    rows = [(1, "one text", "en"), (1, "one text", "en"), (2, None, "en"), (3, "", "en"), (4, "autre", "fr"), (None, "no id", "fr"), (5, "x", None), (6, "long " * 300_000, "en")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string").selectExpr("*", "1 as score", "2 as n")
    model = language.fit(docs, docs["doc_id"].isNotNull())
    assert model.languages == ("en", "fr")
    out = docs.select("doc_id", language.predict(model, docs["text"]).alias("p")).select("doc_id", "p.*").collect()
    assert len(out) == len(rows) and [r["lang_pred"] for r in out][2:4] == ["und", "und"] and out[0] == out[1]
    none = docs.where("false")
    assert language.fit(none, docs["doc_id"].isNotNull()).languages == () and none.select(language.predict(model, none["text"])).count() == 0


@pytest.mark.parametrize("n", [5, 40])
def test_the_sample_is_bounded_and_spread(spark, n):
    docs = spark.range(4000).selectExpr("id as doc_id", "concat('t', id) as text", "if(id % 100 = 0, 'rare', 'often') as lang")
    got = {r["lang"]: r["count"] for r in language.sample(docs, docs["doc_id"] >= 0, rows_per_language=n).groupBy("lang").count().collect()}
    assert set(got) <= {"rare", "often"} and all(abs(c - n) <= 4 * n**0.5 for c in got.values())
