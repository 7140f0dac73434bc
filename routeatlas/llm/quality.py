"""Quality classifier by compression: one zstandard dictionary of good text, one of bad.

A text is compressed in blocks with either dictionary; the difference of the two sizes over
their sum says which dictionary foresaw the text better. A logistic curve, fitted on the fourth of the labelled
rows that built no dictionary, turns the difference into a score between 0 and 1.

The labelled sample is bounded: about `rows_per_class` rows of each label (all where there are fewer), those whose hash of
the id is below that share of the labels. Of its texts, whatever their length, the dictionaries take pieces by a hash of id
and position, at most `pieces_per_text` of each, `dictionary_bytes` in all; only these pieces and the
differences of the calibration rows reach the driver. Scoring reads whole texts, whatever their length.

Defined results: null and empty texts have difference 0 and so the curve's value at 0; ids labelled
both ways teach nothing; repeated label rows count once; with one class or none labelled
every score is 0.5; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeatlas.functions.lineage import scratch, written
from routeatlas.sources.tables import small

ROWS_PER_CLASS = 2000
DICTIONARY_BYTES = 2_000_000
#: Code points of a dictionary piece, and how many pieces one text may give.
PIECE, PIECES_PER_TEXT = 512, 200
BLOCK_BYTES = 512
LEVEL = 9


@dataclass(frozen=True)
class CompressionModel:
    good: bytes
    bad: bytes
    slope: float
    offset: float
    block: int = BLOCK_BYTES
    level: int = LEVEL

    def differences(self, texts: list[str | None]) -> np.ndarray:
        """(bad size - good size) / (bad size + good size) of each whole text."""
        if not self.good or not self.bad:
            return np.zeros(len(texts))
        packers = []
        for raw in (self.good, self.bad):
            known = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            known.precompute_compress(level=self.level)
            packers.append(zstandard.ZstdCompressor(level=self.level, dict_data=known, write_content_size=False, write_checksum=False, write_dict_id=False))
        out = np.zeros(len(texts))
        for i, t in enumerate(texts):
            raw = (t or "").encode("utf-8", "replace")
            if raw:
                g, b = (sum(len(p.compress(raw[at : at + self.block])) for at in range(0, len(raw), self.block)) for p in packers)
                out[i] = (b - g) / (b + g)
        return out

    def scores(self, texts: list[str | None]) -> np.ndarray:
        z = np.clip(self.slope * self.differences(texts) + self.offset, -30, 30)
        return 1 / (1 + np.exp(-z))


def _draw(*values: Column | str) -> Column:
    """A fraction in [0, 1) by hash."""
    return F.pmod(F.xxhash64(F.lit(17), *values), F.lit(1 << 40)) / float(1 << 40)


def _dictionaries(texts: DataFrame, size: int, pieces_per_text: int) -> tuple[bytes, bytes]:
    """Two dictionaries of equal size from (id, y, text): pieces in the order of a hash, so every kind of text has its share."""
    pieces = F.ceil(F.length("text") / PIECE).cast("int")
    cut = texts.select("id", "y", "text", F.explode(F.sequence(F.lit(0), pieces - 1)).alias("at"))
    few = _draw("id", "at") < F.lit(float(pieces_per_text)) / pieces
    cut = cut.where(few).select("y", _draw("id", "at").alias("h"), F.substring("text", F.col("at") * PIECE + 1, F.lit(PIECE)).alias("piece"))
    out = []
    for y in (1, 0):
        # a top-k, not a sort of all: every task sends on its first ones
        rows = cut.where(F.col("y") == y).orderBy("h", "piece").limit(size // PIECE + 1).collect()
        out.append(b"".join(r["piece"].encode("utf-8", "replace") for r in rows))
    size = min(size, *map(len, out))
    return out[0][:size], out[1][:size]


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-5, share: float = 0.5) -> tuple[float, float]:
    """Slope and offset with class 1 weighted as `share` of all; a small ridge keeps separable data finite."""
    spread = float(np.std(x)) or 1.0
    m = np.stack([x / spread, np.ones_like(x)], 1)
    wt = np.where(y > 0, share / max(y.sum(), 1), (1 - share) / max((1 - y).sum(), 1))
    beta = np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(m @ beta, -30, 30)))
        grad = m.T @ (wt * (p - y)) + ridge * beta * [1, 0]
        hess = (m * (wt * p * (1 - p))[:, None]).T @ m + np.diag([ridge, 1e-9])
        step = np.linalg.solve(hess, grad)
        beta -= step
        if abs(step).max() < 1e-9:
            break
    return float(beta[0] / spread), float(beta[1])


def fit(
    docs: DataFrame, labels: DataFrame, learn: Column | None = None, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality",
    rows_per_class: int = ROWS_PER_CLASS, dictionary_bytes: int = DICTIONARY_BYTES, pieces_per_text: int = PIECES_PER_TEXT,
) -> CompressionModel:
    """Learn from the labelled rows for which `learn` (over id_col) holds."""
    marks = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y")).where("id is not null and y in (0, 1)")
    if learn is not None:
        marks = marks.withColumnRenamed("id", id_col).where(learn).withColumnRenamed(id_col, "id")
    marks = marks.groupBy("id").agg(F.min("y").alias("y"), F.max("y").alias("z")).where("y = z").drop("z")
    # how often each label occurs, over all labels: the curve is calibrated to it
    often = {r["y"]: r["count"] for r in marks.groupBy("y").count().collect()}
    if len(often) < 2:
        return CompressionModel(b"", b"", 0.0, 0.0)
    share = F.when(F.col("y") == 1, min(1.0, rows_per_class / often[1])).otherwise(min(1.0, rows_per_class / often[0]))
    drawn = marks.where(_draw("id") < share).withColumn("curve", F.pmod(F.xxhash64(F.lit(29), "id"), F.lit(4)) == 0)
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).where("text <> ''")
    with scratch(docs.sparkSession):
        found = written(texts.join(small(drawn), "id").dropDuplicates(["id", "text"]))
        held = {(r["y"], r["curve"]) for r in found.groupBy("y", "curve").count().collect()}
        if not {y for y, _ in held} == {0, 1}:
            return CompressionModel(b"", b"", 0.0, 0.0)
        # a class of very few rows builds and calibrates with the same ones
        both = [y for y in (0, 1) if len({c for z, c in held if z == y}) < 2]
        built = found.where(~F.col("curve") | F.col("y").isin(both)) if both else found.where(~F.col("curve"))
        bare = CompressionModel(*_dictionaries(built, dictionary_bytes, pieces_per_text), 0.0, 0.0)
        judged = found.where(F.col("curve") | F.col("y").isin(both)) if both else found.where("curve")
        rows = judged.select("y", difference(bare, F.col("text")).alias("x")).orderBy("x", "y").collect()
    slope, offset = _logistic(np.array([r["x"] for r in rows]), np.array([float(r["y"]) for r in rows]), share=often[1] / (often[0] + often[1]))
    return CompressionModel(bare.good, bare.bad, slope, offset)


def difference(model: CompressionModel, text: Column) -> Column:
    """The difference of the two sizes over their sum, of each whole text."""

    @F.pandas_udf("double")
    def size_difference(texts: pd.Series) -> pd.Series:
        return pd.Series(model.differences([None if t is None else str(t) for t in texts.to_numpy(object)]))

    return size_difference(text.cast("string"))


def score(model: CompressionModel, text: Column) -> Column:
    """The calibrated score of each whole text, a double column."""

    @F.pandas_udf("double")
    def quality_score(texts: pd.Series) -> pd.Series:
        return pd.Series(model.scores([None if t is None else str(t) for t in texts.to_numpy(object)]))

    return quality_score(text.cast("string"))


def id_remainder(id_col: str, divisor: int) -> Column:
    """crc32 of the id as text, modulo; null ids give null."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % divisor


def op2_compression_quality(spark, sf_dir: str) -> DataFrame:
    """Every document scored by a model of the labels outside remainder 1 (contract of operator 2)."""
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    model = fit(docs, labels, learn=id_remainder("doc_id", 3) != 1)
    out = docs.select("doc_id", F.coalesce(id_remainder("doc_id", 3) == 1, F.lit(False)).alias("held_out"), score(model, F.col("text")).alias("score"))
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
