"""Language identification by prediction with partial matching over bytes.

For each language the counts of a byte context tree (orders 0 to `order`) are frozen after
training. The cost of a byte is its exact code length: in the longest context that the language's tree
holds, -log2 of its count over count plus distinct followers, or else the escape and the next shorter
context, down to a uniform code over 256 bytes. The language with the shortest total code wins.

Every text, in training and scoring, starts after the same `order` newlines. Each byte with the `order` bytes before
it is one gram; a batch's distinct grams are priced once for each language and a text's code length is the sum over its
bytes, in whole units of 2^-20 bits, so it depends on the text alone and not on its neighbours or on how it is cut.
Whole texts are scored. Counts of all grams are kept; those of shorter contexts are sums of them.

The training sample is bounded: rows whose hash of id and text falls below rows_per_language over the language's
rows, so about rows_per_language whole texts of each language; grams are counted on the executors.

Defined results: null texts and texts without a letter (Unicode category L) are 'und' with score 0; ties go to
the first language in sorted order; nothing to learn from: all 'und'; rows equal in language, id and text
teach once; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROWS_PER_LANGUAGE = 300
ORDER = 4
SLICE = 1_000_000
#: Code lengths are whole numbers of 1 / UNIT bits.
UNIT = 1 << 20
#: Prices of distinct grams that a worker remembers from batch to batch.
MOST_KNOWN = 1_000_000


def _grams(raw: list[bytes], order: int) -> np.ndarray:
    """For each byte of the texts in turn, the `order` bytes before it and itself as one integer, the latest lowest."""
    lead = b"\n" * order
    data = np.frombuffer(b"".join(x for t in raw for x in (lead, t)), np.uint8).astype(np.int64)
    size = np.array([len(t) for t in raw], np.int64)
    at = np.arange(int(size.sum())) + np.repeat(np.arange(1, len(raw) + 1) * order, size)
    gram = np.zeros(len(at), np.int64)
    for back in range(order, -1, -1):
        gram = (gram << 8) | data[at - back]
    return gram


def _found(keys: np.ndarray, values: np.ndarray, asked: np.ndarray) -> np.ndarray:
    """values of the asked keys, 0 where a key isn't there; keys ascend."""
    if not len(keys):
        return np.zeros(len(asked), np.int64)
    at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
    return np.where(keys[at] == asked, values[at], 0)


class Tree:
    """One language: counts of every cell (a context and the byte after it), per context its total and distinct followers.

    A key of a run of k bytes is the bytes and a leading 1, so runs of all lengths share one sorted table.
    """

    def __init__(self, grams: np.ndarray, n: np.ndarray, order: int):
        self.order = order
        cells, counts = [], []
        for k in range(1, order + 2):
            key, of = np.unique((grams & ((1 << 8 * k) - 1)) | (1 << 8 * k), return_inverse=True)
            cells.append(key)
            counts.append(np.bincount(of, n, len(key)).astype(np.int64))
        self.cells, self.n = np.concatenate(cells), np.concatenate(counts)
        self.contexts, first = np.unique(self.cells >> 8, return_index=True)
        self.totals = np.add.reduceat(self.n, first) if len(first) else self.n
        self.kinds = np.diff(np.append(first, len(self.cells)))

    def cost(self, grams: np.ndarray) -> np.ndarray:
        """Bits of each gram's last byte after the bytes before it."""
        bits = np.full(len(grams), 8.0)
        for k in range(1, self.order + 2):
            cell = (grams & ((1 << 8 * k) - 1)) | (1 << 8 * k)
            total, kinds = _found(self.contexts, self.totals, cell >> 8), _found(self.contexts, self.kinds, cell >> 8)
            n = _found(self.cells, self.n, cell)
            room = np.log2(np.maximum(total + kinds, 1))
            bits = np.where(n > 0, room - np.log2(np.maximum(n, 1)), np.where(total > 0, room - np.log2(np.maximum(kinds, 1)) + bits, bits))
        return bits


class ContextTrees:
    def __init__(self, trees: dict[str, Tree], order: int = ORDER):
        self.languages, self.order = tuple(sorted(trees)), order
        self.trees = [trees[x] for x in self.languages]
        self._known, self._price = np.zeros(0, np.int64), np.zeros((0, len(self.languages)), np.int64)

    def prices(self, grams: np.ndarray) -> np.ndarray:
        """Whole units of each distinct, ascending gram for each language."""
        at = np.searchsorted(self._known, grams)
        new = np.ones(len(grams), bool)
        inside = at < len(self._known)
        new[inside] = self._known[at[inside]] != grams[inside]
        fresh = grams[new]
        price = np.stack([np.rint(t.cost(fresh) * UNIT).astype(np.int64) for t in self.trees], 1)
        out = np.empty((len(grams), len(self.trees)), np.int64)
        out[new], out[~new] = price, self._price[at[~new]]
        if len(self._known) + len(fresh) > MOST_KNOWN:
            self._known, self._price = grams, out
        else:
            self._known, self._price = np.insert(self._known, at[new], fresh), np.insert(self._price, at[new], price, axis=0)
        return out

    def _sums(self, grams: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Per language the units of each text; ends: where each text's grams end."""
        distinct, of = np.unique(grams, return_inverse=True)
        price = self.prices(distinct)
        out = np.zeros((len(ends), len(self.languages)), np.int64)
        for l in range(len(self.languages)):
            run = np.concatenate([[0], np.cumsum(price[of, l])])[ends]
            out[:, l] = np.diff(run, prepend=0)
        return out

    def batch(self, texts: list[bytes]) -> np.ndarray:
        """Exact code length in bits of each whole text under each language."""
        out = np.zeros((len(texts), len(self.languages)), np.int64)
        lo = 0
        while lo < len(texts):
            hi, size = lo, 0
            while hi < len(texts) and (hi == lo or size + len(texts[hi]) <= SLICE):
                size += len(texts[hi])
                hi += 1
            if size <= SLICE:
                out[lo:hi] = self._sums(_grams(texts[lo:hi], self.order), np.cumsum([len(t) for t in texts[lo:hi]]))
            else:
                # one long text, piece by piece; each piece takes along the bytes before it
                t = b"\n" * self.order + texts[lo]
                for at in range(0, len(texts[lo]), SLICE):
                    part = _grams([t[at : at + SLICE + self.order]], self.order)[self.order :]
                    out[lo] += self._sums(part, np.array([len(part)]))[0]
            lo = hi
        return out / UNIT

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        if not self.languages:
            return ["und"] * len(texts), np.zeros(len(texts))
        raw = [(t or "").encode("utf-8", "replace") for t in texts]
        spelled = np.array([t is not None and any(map(str.isalpha, t)) for t in texts], bool)
        bits = self.batch(raw)
        n = np.maximum([len(r) for r in raw], 1)
        best = bits.argmin(axis=1)
        # beyond 64 bytes further evidence is averaged, or every score would be 1
        gap = (bits - bits.min(axis=1, keepdims=True)) * np.minimum(1, 64 / n)[:, None]
        score = 1 / np.exp2(-gap).sum(axis=1)
        names = [self.languages[b] if ok else "und" for b, ok in zip(best, spelled, strict=True)]
        return names, np.where(spelled, score, 0.0)


def train(samples: dict[str, list[str]], order: int = ORDER) -> ContextTrees:
    """From texts at hand, as `fit` does from a table."""
    trees = {}
    for name, texts in samples.items():
        grams, n = np.unique(_grams([t.encode("utf-8", "replace") for t in texts], order), return_counts=True)
        trees[name] = Tree(grams, n, order)
    return ContextTrees(trees, order)


def sample(docs: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rows_per_language: int = ROWS_PER_LANGUAGE) -> DataFrame:
    """(lang, text): about rows_per_language of each language's rows for which `learn` holds, or all where there are fewer."""
    rows = docs.where(learn).select(F.col(lang_col).cast("string").alias("lang"), F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).where("lang is not null and text <> ''")
    # one row a language, as the model has one tree a language: known to the driver, so no text is shuffled by its language
    n = [(r["lang"], min(1.0, rows_per_language / r["count"])) for r in rows.groupBy("lang").count().collect()]
    shares = docs.sparkSession.createDataFrame(n, "lang string, share double")
    draw = F.pmod(F.xxhash64(F.lit(23), "id", "text"), F.lit(1 << 40)) / float(1 << 40)
    return rows.join(F.broadcast(shares), "lang").where(draw < F.col("share")).dropDuplicates(["lang", "id", "text"]).select("lang", "text")


def fit(docs: DataFrame, learn: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rows_per_language: int = ROWS_PER_LANGUAGE, order: int = ORDER) -> ContextTrees:
    """Learn from the bounded `sample`; the driver gets its distinct grams of order + 1 bytes, no texts."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for name, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                grams, n = np.unique(_grams([text.encode("utf-8", "replace")], order), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(grams), pa.string()), pa.array(grams), pa.array(n.astype(np.int64))], ["lang", "gram", "n"])

    rows = sample(docs, learn, id_col, text_col, lang_col, rows_per_language)
    found = rows.mapInArrow(count, "lang string, gram bigint, n bigint").groupBy("lang", "gram").agg(F.sum("n").alias("n")).toPandas()
    return ContextTrees({str(name): Tree(g["gram"].to_numpy(np.int64), g["n"].to_numpy(np.int64), order) for name, g in found.groupby("lang")}, order)


def predict(model: ContextTrees, text: Column) -> Column:
    """struct<lang_pred, score> of each whole text."""
    shared: list[ContextTrees] = [model]

    @F.pandas_udf("lang_pred string, score double")
    def language_of(texts: pd.Series) -> pd.DataFrame:
        names, score = shared[0].predict([None if t is None else str(t) for t in texts.to_numpy(object)])
        return pd.DataFrame({"lang_pred": names, "score": score})

    return language_of(text.cast("string"))


def op6_ppm_language(spark, sf_dir: str) -> DataFrame:
    """The language of every document, learnt outside remainder 0 (contract of operator 6)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    left = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5
    model = fit(docs, left != 0)
    out = docs.select("doc_id", F.coalesce(left == 0, F.lit(False)).alias("held_out"), predict(model, F.col("text")).alias("p"))
    return out.select("doc_id", "held_out", "p.lang_pred", "p.score")
