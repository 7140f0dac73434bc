"""Classes, not ids, are what links: ids of several texts, repeated rows, large postings."""

from __future__ import annotations

import numpy as np
import pytest

from routeatlas.llm import neardup
from tests.llm.test_operators import brute


def words(seed: int, n: int = 60) -> list[str]:
    return [f"s{seed}w{i}" for i in range(n)]


def test_every_text_of_an_id_keeps_its_links(spark):
    a, b = words(1), words(2)
    text = lambda w: " ".join(w)
    rows = [(1, text(a)), (1, text(b)), (2, text([*a, "w"])), (3, text([*b, "w"])), (4, text(words(3))), (4, text(words(3))), (5, None), (5, text([*words(3), "w"])), (None, text(a)), (None, text(words(9, 70)))]
    for part in (1, 5):
        got = {(r["doc_id"], r["n_shingles"]): r["component_id"] for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string").repartition(part), k=2).collect()}
        assert got == {(1, 59): 1, (2, 60): 1, (3, 60): 1, (4, 59): 4, (5, 0): 5, (5, 60): 4, (None, 59): 1, (None, 69): None}


def test_string_ids(spark):
    rows = [("b", " ".join(words(1))), ("a", " ".join([*words(1), "x"])), ("c", "")]
    got = {r["doc_id"]: (r["component_id"], r["kept"]) for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id string, text string")).collect()}
    assert got == {"a": ("a", True), "b": ("a", False), "c": ("c", True)}


@pytest.mark.parametrize("block", [3, 4096])
def test_blocks_of_a_posting_lose_no_pair(spark, block, monkeypatch):
    """Many chains in one neighbourhood, where centres reach few."""
    monkeypatch.setattr(neardup, "BLOCK", block)
    rng = np.random.default_rng(8)
    base, rows = words(5, 80), []
    for i in range(60):
        t = list(base)
        for p in rng.choice(80, rng.integers(3, 9), replace=False):
            t[p] = f"u{rng.integers(0, 9)}p{p}"
        rows.append((i, " ".join(t)))
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), k=2).collect()}
    assert got == brute(rows, 2)


def test_passes_end_once_no_posting_holds_two_components(spark, monkeypatch):
    """The centres link the whole group at once, so nothing is left to try; between the passes finished jobs are let go."""
    tried, let_go = [], []
    for name in ("_outsiders", "_all_between"):
        monkeypatch.setattr(neardup, name, lambda *a, real=getattr(neardup, name), name=name: tried.append(name) or real(*a))
    monkeypatch.setattr(neardup, "release", lambda s: let_go.append(1))
    rows = [(i, " ".join([*words(1)[:-1], f"x{i}"])) for i in range(6)] + [(10 + i, " ".join(words(20 + i))) for i in range(3)]
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), k=2).collect()}
    assert got == {**dict.fromkeys(range(6), 0), 10: 10, 11: 11, 12: 12}
    assert not tried and len(let_go) >= 3
