"""Edits that differing branches and phrases must show."""

from __future__ import annotations

import itertools

import numpy as np
from pyspark.sql import functions as F

from routeatlas.llm import fingerprint as fp


def test_moves_repeats_and_null_ids_are_located(spark):
    words = ["a", "b", "c", "x1", "x2", "x3", "x4", "x5", "x6", "x7", "x8", "x9"]
    long = [words[i * i % 12] for i in range(40)]
    pairs = [(["a", "b"], ["b", "a"]), (["a", "b"], ["a", "a", "b"]), (["a", "b"], ["a", "b"]), (long, long[::-1]), (long, [*long, "a"]), (long, long[1:])]
    pairs += [(list(p), list(q)) for p, q in itertools.product(itertools.product("ab", repeat=3), repeat=2)]
    ids = [None, *range(1, len(pairs))]
    tree = lambda side: fp.trees(spark.createDataFrame([(i, "\n".join(p[side])) for i, p in zip(ids, pairs, strict=True)], "doc_id bigint, text string"))
    sides = [tree(0), tree(1)]
    got = [{}, {}]
    for i in (0, 1):
        for r in fp.differing(sides[i], sides[1 - i]).collect():
            got[i].setdefault(r["doc_id"], []).append(r["at"])
    assert sorted(got[0][None]) == [0, 1] and 1 not in got[0] and got[1][1] == [1]
    for i, (p, q) in zip(ids, pairs, strict=True):
        assert (p != q) == (i in got[0] or i in got[1]), (p, q)


def test_a_long_text_without_blanks_keeps_its_unchanged_part(spark):
    text = "".join(chr(97 + i * i % 26) + str(i) for i in range(400))
    df = spark.createDataFrame([(text, text[: len(text) * 3 // 4] + "z" * 300)], "a string, b string")
    (got,) = fp.with_branches(fp.with_branches(df, "a", "x"), "b", "y").select(fp.likeness(F.col("x"), F.col("y"))).first()
    assert got > 0.6


def test_likeness_is_that_of_the_leaves(spark):
    """Against the plain measure over all leaves: exact for few leaves, near for many, and never below what equal sections prove."""
    rng = np.random.default_rng(6)
    line = lambda: " ".join(f"w{x}" for x in rng.integers(0, 5000, 24))
    rows = []
    for n in (1, 2, 40, 400):
        for share in (0.0, 0.2, 0.5, 0.9, 1.0):
            a = [line() for _ in range(n)]
            rows.append(("\n".join(a), "\n".join([*a[: int(n * share)], *(line() for _ in range(n - int(n * share)))])))
    rows += [("", ""), ("", "x"), ("a b c d e f g h", "a b c d x y z")]
    df = fp.with_branches(fp.with_branches(spark.createDataFrame(rows, "a string, b string"), "a", "x"), "b", "y")
    got = df.select("a", "b", fp.likeness(F.col("x"), F.col("y")).alias("s"), fp.phrases(F.col("a")).alias("p"), fp.phrases(F.col("b")).alias("q"), fp.fingerprint(F.col("x")).alias("f")).collect()
    for r in got:
        p, q = set(r["p"]), set(r["q"])
        want = 1.0 if r["a"] == r["b"] else 2 * len(p & q) / max(len(p) + len(q), 1)
        assert abs(r["s"] - want) < (0.01 if len(p | q) <= fp.SKETCH else 0.2), (len(p), r["s"], want)
        if len(r["a"]) > 20_000:
            assert len(r["f"]) < 0.05 * len(r["a"])


def test_an_edit_is_located(spark):
    base = [f"line {i * i % 37} of {i}" for i in range(60)]
    edits = {"swap": [*base[:20], base[21], base[20], *base[22:]], "deletion": base[:30] + base[31:], "insertion": [*base[:40], "new one", *base[40:]], "change": [*base[:50], "changed", *base[51:]]}
    ids = dict(enumerate(edits))
    tree = lambda texts: fp.trees(spark.createDataFrame([(i, "\n".join(t)) for i, t in texts], "doc_id bigint, text string"))
    old, new = tree([(i, base) for i in ids]), tree([(i, edits[n]) for i, n in ids.items()])
    at = lambda a, b: {(ids[r["doc_id"]], r["at"]) for r in fp.differing(a, b).collect()}
    assert at(old, new) == {("swap", 20), ("swap", 21), ("deletion", 30), ("change", 50)}
    assert at(new, old) == {("swap", 20), ("swap", 21), ("insertion", 40), ("change", 50)}


def test_neighbours_of_any_ids(spark, monkeypatch):
    monkeypatch.setattr(fp, "ROWS_PER_CELL", 7)
    lists = [[*range(499), 10**15], [None, *range(60)], [f"k{i * 7919 % 1000:04d}" for i in range(80)], [5] * 40 + [6, 7], [3]]
    for ids in lists:
        kind = "string" if isinstance(ids[-1], str) else "bigint"
        df = spark.createDataFrame([(x, f"t{i}") for i, x in enumerate(ids)], f"doc_id {kind}, text string").withColumn("lent", F.lit("clash"))
        got = fp.with_next(df).collect()
        assert len(got) == len(ids)
        after = {r["text"]: r["next_text"] for r in got}
        assert sorted(after.values()) == sorted(after)
        order = sorted(range(len(ids)), key=lambda i: (ids[i] is not None, ids[i] if ids[i] is not None else 0))
        if len(set(ids)) == len(ids):
            assert all(after[f"t{a}"] == f"t{b}" for a, b in zip(order, order[1:] + order[:1], strict=True))
    cells = fp._cells(spark.createDataFrame([(x, "") for x in lists[0]], "doc_id bigint, text string"), "doc_id", "text")
    assert cells[2] > 60
