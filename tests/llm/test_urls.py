"""The URL language models against exact counts."""

from __future__ import annotations

import math
import zlib
from collections import Counter, defaultdict

import numpy as np

from routeatlas.llm import urls


def by_hand(rows, url):
    """The log-likelihood difference per byte, from dictionaries of all contexts."""

    def padded(u):
        return ["begin"] * urls.ORDER + list(u.encode()) + ["end"]

    def log(c):
        seen = defaultdict(Counter)
        for u, y in rows:
            s = padded(u)
            if y == c and zlib.crc32(u.encode()) % 5:
                for i in range(urls.ORDER, len(s)):
                    for k in range(urls.ORDER + 1):
                        seen[tuple(s[i - k : i])][s[i]] += 1
        total, s = 0.0, padded(url)
        for i in range(urls.ORDER, len(s)):
            p = 1 / 257
            for k in range(urls.ORDER + 1):
                got = seen[tuple(s[i - k : i])]
                if got:
                    p = (got[s[i]] + len(got) * p) / (got.total() + len(got))
            total += math.log(p)
        return total

    return (log(1) - log(0)) / (len(url.encode()) + 1)


def test_counts_are_exact_for_many_contexts(spark):
    rng = np.random.default_rng(5)
    word = lambda: "".join(map(chr, rng.choice([*range(97, 123), *range(48, 58), 1, 2, 233, 252], 12)))
    rows = [(f"http://{word()}.org/{word()}", i % 2) for i in range(1500)]
    model = urls.fit(spark.createDataFrame(rows, "url string, accepted int"))
    asked = [rows[0][0], rows[1][0], f"http://{word()}.org/\x01{word()}", ""]
    assert np.allclose(model.differences(asked), [by_hand(rows, u) for u in asked], atol=1e-9)


def test_letters_outside_ascii_are_told_apart(spark):
    rows = [(f"http://a.org/{'é' if y else 'ü'}{i}", y) for i in range(60) for y in (0, 1)]
    model = urls.fit(spark.createDataFrame(rows, "url string, accepted int"))
    good, bad = model.differences(["http://b.net/é", "http://b.net/ü"])
    assert good > 0 > bad


def test_the_ratio_separates_unruled_urls(spark):
    """Hosts that no rule covers are judged by the likeness of their paths to ruled ones."""
    rows = [(i, f"http://h{i}.{'org' if i % 2 else 'com/de'}/{'guide/page' if i % 2 else 'cheap/deal'}-{i}") for i in range(400)]
    rows += [(1000 + i, f"http://new{i}.net/{'guide/page' if i % 2 else 'cheap/deal'}-{i}") for i in range(100)]
    got = urls.judge(spark.createDataFrame(rows, "page_id bigint, url string")).where("page_id >= 1000").collect()
    assert len(got) == 100 and all(r["rule"] is None for r in got)
    assert sum((r["verdict"] == "allow") == bool(r["page_id"] % 2) for r in got) > 95


def test_very_long_urls(spark):
    long = "http://a.org/" + "x/é?" * 100_000
    rows = [(1, long), (2, long), (3, "http://b.com/de/1"), (4, "http://c.net/" + "y" * 300_000), (None, "://"), (None, None)]
    got = {(r["page_id"], r["host"]): r for r in urls.judge(spark.createDataFrame(rows, "page_id bigint, url string").selectExpr("*", "1 as host", "2 as ruled")).collect()}
    assert len(got) == 5 and got[1, "a.org"]["path"] == got[2, "a.org"]["path"] == "/x/é" and got[4, "c.net"]["verdict"] in ("allow", "block")
    assert got[1, "a.org"]["score"] == got[2, "a.org"]["score"]
