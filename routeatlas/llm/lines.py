"""Line deduplication on range-partitioned hashes with secondary sort and keep bitmaps.

Every line becomes (128-bit hash of its key, document, position): no line text is moved. The rows are
range-partitioned and sorted by (hash, document, position), so a frequent line may run across
partitions. Two streaming passes over the same sorted, checkpointed partitions follow. The first returns each
partition's first and last run only (two rows a partition, merged on the driver). The second streams run by run,
knows from the merged edges what a run holds beyond its partition, and emits the positions to drop. These become one compressed keep
bitmap per document; documents without a dropped line have none.

mode 'all': keys found in at least min_docs documents lose every line. mode 'first': of keys with
min_docs or more documents the first occurrence (smallest document key, then position) stays.

Defined results: a null or empty text is one empty line; keys shorter than min_chars code points are never
dropped; documents are told apart by (doc_id, text hash), so repeated rows are one document and are
treated alike; a null doc_id is an id like any other; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeatlas.functions.lineage import cut

# The blanks that a key is stripped of, and the letters it is folded by.
BLANKS = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(BLANKS)), UPPER, LOWER)


def _lines(docs: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    d, e = document_keys(id_col, text_col)
    lines = F.split(F.coalesce(F.col(text_col).cast("string"), F.lit("")), "\n", -1)
    named = docs.select(d.alias("d"), e.alias("e"), F.posexplode(lines).alias("pos", "line"))
    keyed = named.withColumn("key", line_key(F.col("line"))).where(F.length("key") >= min_chars)
    h, g = two_hashes("key")
    return keyed.select(h.alias("h"), g.alias("g"), "d", "e", "pos")


def two_hashes(*values: str | Column) -> tuple[Column, Column]:
    """Two 64-bit hashes that don't follow from each other: a seed hashed first changes the state that the values meet."""
    return F.xxhash64(*values), F.xxhash64(F.lit(7), *values)


def document_keys(id_col: str, text_col: str) -> tuple[Column, Column]:
    """128 bits of (id, text)."""
    one, two = two_hashes(F.coalesce(F.col(text_col).cast("string"), F.lit("")))
    return F.xxhash64(F.col(id_col), one), F.xxhash64(F.lit(7), F.col(id_col), two)


class _Run:
    """What is known of a run of equal keys: documents so far, the current document, lines held back."""

    def __init__(self, key: tuple[int, int]):
        self.key, self.docs, self.last, self.first, self.n = key, 0, None, None, 0


def _edges(part: Iterator[pa.RecordBatch], pid: int) -> Iterator[tuple]:
    first, run = None, None
    for b in part:
        h, g, d, e, p = (b.column(i).to_numpy(zero_copy_only=False) for i in range(5))
        if not len(h):
            continue
        new = np.concatenate([[True], (h[1:] != h[:-1]) | (g[1:] != g[:-1])])
        starts = np.flatnonzero(new)
        fresh = np.concatenate([[True], (d[1:] != d[:-1]) | (e[1:] != e[:-1])]) | new
        per = np.add.reduceat(fresh, starts)
        for j in sorted({0, len(starts) - 1}) if len(starts) > 1 else [0]:
            s = starts[j]
            t = starts[j + 1] if j + 1 < len(starts) else len(h)
            key = (int(h[s]), int(g[s]))
            if run is not None and run.key == key:
                same = run.last == (int(d[s]), int(e[s]))
                run.docs += int(per[j]) - same
            else:
                if run is not None and first is None:
                    first = run
                run = _Run(key)
                run.docs, run.first = int(per[j]), (int(d[s]), int(e[s]))
            run.last = (int(d[t - 1]), int(e[t - 1]))
            if first is None and len(starts) > 1 and j == 0:
                first = run
    if run is not None:
        for r in [run] if first is None or first is run else [first, run]:
            yield (pid, *r.key, r.docs, *r.first, *r.last)


def _merge(rows: list[tuple]) -> dict[tuple[int, int, int], tuple[int, bool, tuple | None]]:
    """(partition, key) -> (documents in the whole run, whether it began earlier, the document it began or went on from)."""
    rows = sorted(rows, key=lambda r: (r[0],))
    chains: list[list[tuple]] = []
    for r in rows:
        if chains and chains[-1][-1][1:3] == r[1:3] and chains[-1][-1][0] < r[0]:
            chains[-1].append(r)
        else:
            chains.append([r])
    out = {}
    for chain in chains:
        total, last = 0, None
        for r in chain:
            total += r[3] - (last == r[4:6])
            last = r[6:8]
        for i, r in enumerate(chain):
            out[r[0], r[1], r[2]] = (total, i > 0, None)
    return out


def _drops(part: Iterator[pa.RecordBatch], pid: int, known: dict, min_docs: int, first_stays: bool) -> Iterator[pa.RecordBatch]:
    held: list[np.ndarray] = []  # rows of an open run that may yet stay below min_docs
    key, docs, last, begun, decided = None, 0, None, False, None

    def out(d: np.ndarray, e: np.ndarray, p: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(d), pa.array(e), pa.array(p)], ["d", "e", "pos"])

    for b in part:
        h, g, d, e, p = (b.column(i).to_numpy(zero_copy_only=False) for i in range(5))
        if not len(h):
            continue
        new = np.concatenate([[True], (h[1:] != h[:-1]) | (g[1:] != g[:-1])])
        starts = np.flatnonzero(new)
        ends = np.append(starts[1:], len(h))
        fresh = np.concatenate([[True], (d[1:] != d[:-1]) | (e[1:] != e[:-1])]) | new
        per = np.add.reduceat(fresh, starts)
        drop = np.zeros(len(h), bool)
        for j, (s, t) in enumerate(zip(starts, ends, strict=True)):
            k = (int(h[s]), int(g[s]))
            inner = 0 < j < len(starts) - 1
            if inner:
                if per[j] >= min_docs:
                    drop[s + first_stays : t] = True
                continue
            if k != key:
                key, docs, last, held = k, 0, None, []
                total, begun, _ = known.get((pid, *k), (None, False, None))
                decided = None if total is None else total >= min_docs
            docs += int(per[j]) - (last == (int(d[s]), int(e[s])))
            last = (int(d[t - 1]), int(e[t - 1]))
            keep_one = first_stays and not begun
            begun = True
            if decided is None and docs >= min_docs:
                decided = True
                for x in held:
                    yield out(*x)
                held = []
            if decided:
                drop[s + keep_one : t] = True
            elif decided is None:
                held.append((d[s + keep_one : t], e[s + keep_one : t], p[s + keep_one : t]))
        if drop.any():
            yield out(d[drop], e[drop], p[drop])


def keep_bitmaps(docs: DataFrame, min_docs: int = 10, min_chars: int = 1, mode: str = "all", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(d, e, bitmap): for each document that loses lines, a zlib-compressed bitmap with 1 for lines that stay.

    d and e are the two 64-bit document keys of `document_keys`. Bits beyond the bitmap's end stay.
    """
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    lines = _lines(docs, id_col, text_col, min_chars).repartitionByRange(parts, "h", "g", "d", "e", "pos").sortWithinPartitions("h", "g", "d", "e", "pos")
    lines = cut(lines.withColumn("pid", F.spark_partition_id()))

    def edges(part: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = iter(part)
        for b in part:
            if b.num_rows:
                pid = b.column(5)[0].as_py()
                rows = list(_edges((x for y in ([b], part) for x in y), pid))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["pid", "h", "g", "n", "fd", "fe", "ld", "le"])

    found = lines.mapInArrow(edges, "pid bigint, h bigint, g bigint, n bigint, fd bigint, fe bigint, ld bigint, le bigint")
    known = _merge([tuple(r) for r in found.collect()])  # two rows a partition

    def drops(part: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = iter(part)
        for b in part:
            if b.num_rows:
                yield from _drops((x for y in ([b], part) for x in y), b.column(5)[0].as_py(), known, min_docs, mode == "first")

    gone = lines.mapInArrow(drops, "d bigint, e bigint, pos int").groupBy("d", "e").agg(F.collect_set("pos").alias("gone"))

    @F.pandas_udf("binary")
    def packed(gone: pd.Series) -> pd.Series:
        out = []
        for at in gone:
            at = np.asarray(at, np.int64)
            bits = np.ones(int(at.max()) + 1, np.uint8)
            bits[at] = 0
            out.append(zlib.compress(np.packbits(bits).tobytes() + len(bits).to_bytes(8, "little")))
        return pd.Series(out)

    return gone.select("d", "e", packed("gone").alias("bitmap"))


def unpacked(bitmap: bytes | None, n: int) -> np.ndarray:
    """The keep flags of n lines."""
    keep = np.ones(n, bool)
    if bitmap is not None:
        raw = zlib.decompress(bitmap)
        size = int.from_bytes(raw[-8:], "little")
        keep[:size] = np.unpackbits(np.frombuffer(raw[:-8], np.uint8))[:size].astype(bool)
    return keep


def apply_bitmaps(docs: DataFrame, bitmaps: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with `bitmap` beside each row (null: all lines stay)."""
    d, e = document_keys(id_col, text_col)
    named = docs.withColumns({"__d": d, "__e": e})
    met = named.join(bitmaps.select(F.col("d").alias("__d"), F.col("e").alias("__e"), F.col("bitmap").alias("__bitmap")), ["__d", "__e"], "left")
    return met.select(*docs.columns, "__bitmap")


def kept_text(text: Column, bitmap: Column, digest: bool = False) -> Column:
    """struct<n_lines, n_dropped, kept>: the text without dropped lines, or with digest its SHA-256 (kept_sha256)."""

    @F.pandas_udf(f"n_lines bigint, n_dropped bigint, {'kept_sha256' if digest else 'kept'} string")
    def kept(texts: pd.Series, bitmaps: pd.Series) -> pd.DataFrame:
        rows = []
        for t, b in zip(texts, bitmaps, strict=True):
            lines = ("" if t is None else t).split("\n")
            keep = unpacked(b, len(lines))
            left = "\n".join(x for x, k in zip(lines, keep, strict=True) if k)
            rows.append((len(lines), int((~keep).sum()), hashlib.sha256(left.encode("utf-8")).hexdigest() if digest else left))
        return pd.DataFrame(rows, columns=["n_lines", "n_dropped", "kept_sha256" if digest else "kept"])

    return kept(text, bitmap)


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    """Lines found in ten documents or more go everywhere (contract of operator 10)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = apply_bitmaps(docs, keep_bitmaps(docs, 10, 1, "all"))
    return out.select("doc_id", kept_text(F.col("text"), F.col("__bitmap"), digest=True).alias("k")).select("doc_id", "k.*")


OP10_SQL = """
WITH l AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS pos FROM documents),
k AS (SELECT doc_id, pos, line, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
f AS (SELECT key FROM k WHERE length(key) >= 1 GROUP BY key HAVING count(DISTINCT doc_id) >= 10)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE key IN (SELECT key FROM f)) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE key NOT IN (SELECT key FROM f)), '')) AS kept_sha256
FROM k GROUP BY doc_id
"""
