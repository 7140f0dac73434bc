"""URL filter: host and path rules first, a character language-model ratio for the rest.

Two variable-order Markov models, one of accepted and one of rejected URLs, are counted over all URLs that a
rule decides. The probability of a character is interpolated from the empty context up to `order`
bytes with Witten-Bell weights (a context's distinct followers say how much goes to the shorter one). Counts are
exact: a cell is a class, a context and the byte after it, over all 256 bytes, with begin and end marks outside them; the
models hold the cells that occur, so their size follows the distinct contexts. Only cells of the longest contexts are gathered, the others are sums. A URL's score is the
log-likelihood difference divided by its length in bytes, set against a logistic curve fitted on a fifth of the
ruled URLs that the counts leave out, with both classes weighted alike.

Defined results: a null URL or one without '://' has empty host and path, matches no rule and is judged on
its text (null: empty, difference 0); where one class has no ruled URL, everything unruled is allowed
with score 0.5; repeated rows are judged alike; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeatlas.llm.quality import _logistic

ORDER = 4
#: Marks before and after each URL, beyond the 256 bytes; a symbol has SYMBOL_BITS; what may follow a context is a byte or the end.
BEGIN, END, SYMBOL_BITS, FOLLOWERS = 256, 257, 9, 257
#: A context's id is its class, its order and its symbols; a cell's id is that of its context, then its symbol.
ORDER_AT, CLASS_AT = ORDER * SYMBOL_BITS, ORDER * SYMBOL_BITS + 3
BINS, SPAN = 400, 4.0

# The rules (host, path, verdict).
RULES = (
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
)
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url)))
    host = F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), UPPER, LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def rule_of(host: Column, path: Column, rules: tuple = RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else nulls."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(p))
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def _symbols(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """All URLs' bytes joined, `ORDER` begin marks before and one end mark after each; row ends."""
    raw = [b"\0" * ORDER + (t or "").encode("utf-8", "replace") + b"\0" for t in texts]
    s, ends = np.frombuffer(b"".join(raw), np.uint8).astype(np.int64), np.cumsum([len(r) for r in raw], dtype=np.int64)
    begins = np.concatenate([[0], ends[:-1]]).astype(np.int64)
    s[(begins[:, None] + np.arange(ORDER)).ravel()] = BEGIN
    s[ends - 1] = END
    return s, ends


def _grams(s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where a byte or an end mark stands, and the `ORDER` symbols before it (the nearest in the lowest bits)."""
    live = np.flatnonzero(s != BEGIN)
    last = np.zeros(len(live), np.int64)
    for k in range(ORDER, 0, -1):
        last = (last << SYMBOL_BITS) | s[live - k]
    return live, last


def _contexts(last: np.ndarray, k: int, accepted: int | np.ndarray) -> np.ndarray:
    """Ids of the contexts of the nearest k symbols in a class."""
    return (last & ((1 << k * SYMBOL_BITS) - 1)) | (k << ORDER_AT) | (accepted << CLASS_AT)


def _found(ids: np.ndarray, values: np.ndarray, asked: np.ndarray) -> np.ndarray:
    """values of the asked ids, 0 where an id isn't there; ids ascend."""
    at = np.minimum(np.searchsorted(ids, asked), len(ids) - 1)
    return np.where(ids[at] == asked, values[at], 0)


class Counts:
    """Exact counts of cells, and of their contexts the totals and the distinct followers.

    Given are the cells of the longest contexts; each character has one, so those of shorter contexts are sums of them.
    """

    def __init__(self, longest: np.ndarray, counts: np.ndarray):
        accepted, last, symbol = longest >> SYMBOL_BITS + CLASS_AT, longest >> SYMBOL_BITS, longest & ((1 << SYMBOL_BITS) - 1)
        every = np.concatenate([(_contexts(last, k, accepted) << SYMBOL_BITS) | symbol for k in range(ORDER + 1)])
        self.cells, of = np.unique(every, return_inverse=True)
        self.n = np.bincount(of, np.tile(counts, ORDER + 1), len(self.cells)).astype(np.int64)
        self.contexts, first = np.unique(self.cells >> SYMBOL_BITS, return_index=True)
        self.totals, self.kinds = np.add.reduceat(self.n, first), np.diff(np.append(first, len(self.cells)))

    def logs(self, last: np.ndarray, symbol: np.ndarray, accepted: int) -> np.ndarray:
        """Log-probability in a class of each symbol after the symbols in `last`."""
        p = np.full(len(symbol), 1 / FOLLOWERS)
        for k in range(ORDER + 1):
            ctx = _contexts(last, k, accepted)
            n, q = _found(self.contexts, self.totals, ctx), _found(self.contexts, self.kinds, ctx)
            p = np.where(n > 0, (_found(self.cells, self.n, (ctx << SYMBOL_BITS) | symbol) + q * p) / np.maximum(n + q, 1), p)
        return np.log(p)


@dataclass(frozen=True)
class UrlModels:
    counts: Counts | None
    slope: float = 0.0
    offset: float = 0.0

    def differences(self, texts: list[str | None]) -> np.ndarray:
        """Log-likelihood accepted minus rejected, per byte (end mark included)."""
        if self.counts is None or not len(texts):
            return np.zeros(len(texts))
        s, ends = _symbols(texts)
        live, last = _grams(s)
        gram, of = np.unique((last << SYMBOL_BITS) | s[live], return_inverse=True)
        last, symbol = gram >> SYMBOL_BITS, gram & ((1 << SYMBOL_BITS) - 1)
        ratio = np.zeros(len(s))
        ratio[live] = (self.counts.logs(last, symbol, 1) - self.counts.logs(last, symbol, 0))[of]
        sums = np.concatenate([[0], np.cumsum(ratio)])
        begins = np.concatenate([[0], ends[:-1]])
        chars = np.maximum(ends - begins - ORDER, 1)
        return (sums[ends] - sums[begins]) / chars

    def scores(self, texts: list[str | None]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.differences(texts) + self.offset, -30, 30)))


def fit(ruled: DataFrame) -> UrlModels:
    """From (url, accepted 0/1) rows: counts over all but a fifth, the curve from histograms of that fifth."""
    fifth = F.crc32(F.col("url").cast("binary")) % 5 == 0

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            y = b.column(1).to_numpy(zero_copy_only=False)
            texts = b.column(0).to_pylist()
            for c in (0, 1):
                own = [t for t, v in zip(texts, y, strict=True) if v == c]
                if own:
                    s, _ = _symbols(own)
                    live, last = _grams(s)
                    cell, n = np.unique((_contexts(last, ORDER, c) << SYMBOL_BITS) | s[live], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array(cell), pa.array(n.astype(np.int64))], ["cell", "n"])

    counted = ruled.where(~fifth).mapInArrow(count, "cell bigint, n bigint").groupBy("cell").agg(F.sum("n").alias("n")).toPandas()
    cells = counted["cell"].to_numpy(np.int64)
    if len(set((cells >> SYMBOL_BITS + CLASS_AT).tolist())) < 2:
        return UrlModels(None)
    counts = Counts(cells, counted["n"].to_numpy(np.int64))
    bare = UrlModels(counts)
    held = ruled.where(fifth).select("accepted", difference(bare, F.col("url")).alias("x"))
    bins = held.groupBy("accepted", F.floor((F.greatest(F.least("x", F.lit(SPAN)), F.lit(-SPAN)) + SPAN) * BINS / (2 * SPAN)).alias("bin")).count().collect()
    x = np.repeat([(r["bin"] + 0.5) * 2 * SPAN / BINS - SPAN for r in bins], [1] * len(bins))
    w = np.array([r["count"] for r in bins], float)
    y = np.array([r["accepted"] for r in bins], float)
    if len(set(y.tolist())) < 2:
        return UrlModels(counts, 10.0, 0.0)
    repeats = np.maximum(1, np.round(1000 * w / np.where(y > 0, w[y > 0].sum(), w[y == 0].sum()))).astype(int)
    slope, offset = _logistic(np.repeat(x, repeats), np.repeat(y, repeats))
    return UrlModels(counts, slope, offset)


def difference(models: UrlModels, url: Column) -> Column:
    @F.pandas_udf("double")
    def url_difference(urls: pd.Series) -> pd.Series:
        return pd.Series(models.differences([None if u is None else str(u) for u in urls.to_numpy(object)]))

    return url_difference(url)


def score(models: UrlModels, url: Column) -> Column:
    @F.pandas_udf("double")
    def url_score(urls: pd.Series) -> pd.Series:
        return pd.Series(models.scores([None if u is None else str(u) for u in urls.to_numpy(object)]))

    return url_score(url)


def judge(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules: tuple = RULES) -> DataFrame:
    """(id, host, path, rule, verdict, score): the rule's verdict, else allow where the score reaches 0.5."""
    url = F.col(url_col).cast("string")
    rows = pages.select(F.col(id_col).alias("__id"), url.alias("url"))
    host, path = host_and_path(F.col("url"))
    rows = rows.withColumns({"host": host, "path": path})
    name, verdict = rule_of(F.col("host"), F.col("path"), rules)
    rows = rows.withColumns({"rule": name, "ruled": verdict})
    models = fit(rows.where("ruled is not null").select("url", (F.col("ruled") == "allow").cast("int").alias("accepted")))
    rows = rows.withColumn("score", score(models, F.col("url")))
    said = F.coalesce("ruled", F.when(F.col("score") >= 0.5, "allow").otherwise("block"))
    return rows.select(F.col("__id").alias(id_col), "host", "path", "rule", said.alias("verdict"), "score")


def op4_url_filter(spark, sf_dir: str) -> DataFrame:
    """Every page's URL judged (contract of operator 4)."""
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"))
