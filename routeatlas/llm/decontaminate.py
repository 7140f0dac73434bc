"""Benchmark decontamination by a prefix-filtered set join with exact verification.

Each benchmark item is cut into windows of `window` consecutive words (a shorter item is one
window). A window is a set of word shingles; since an occurrence must contain all of them
(containment 1), one necessary token is enough for its prefix: its rarest shingle, by occurrences
counted over all documents. Documents are probed for prefix tokens only. A hit at word p
proposes the window at p minus the token's offset; the length bound (enough words in the
document) and the positional bound (start and end inside it) discard proposals before the words
themselves are compared, one by one.

The benchmark is taken in blocks of about `block_words` words (an item is never cut), held as flat arrays of about 50 bytes a word
and one at a time, so what the driver holds and what is broadcast is bounded whatever the benchmark's size; every block is matched
against all documents. With one block, the usual case, no row is shuffled. With more, the hits (not texts) of
each block are written and merged by (doc_id, text hash).

Defined results: a null or wordless document has no words and no hits; a null or wordless item has no
window; items with a null id are shown as 'null'; repeated item rows count once; repeated document rows
are judged alike; an empty benchmark leaves all clean; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.llm.words import ALNUM, Words, mix, sequence_hash, slices, utf8

WINDOW = 13
SHINGLE = 5
BLOCK_WORDS = 1_000_000


class Block:
    """The distinct windows of some benchmark items, as places in the items' words.

    Windows are equal if two independent 64-bit hashes of their words are; matches are compared byte by byte.
    """

    def __init__(self, items: list[tuple[str, str]], window: int, shingle: int):
        self.shingle = shingle
        self.ids = sorted({i for i, _ in items})
        number = {i: n for n, i in enumerate(self.ids)}
        data, offsets = utf8(pa.array([t for _, t in items], pa.large_string()))
        self.words = words = Words(data, offsets, ALNUM)
        sizes = np.minimum(words.count(), window)
        per = np.where(sizes > 0, words.count() - sizes + 1, 0)
        at = np.repeat(words.first[:-1], per) + _ramp(per)
        size, item = np.repeat(sizes, per), np.repeat(np.array([number[i] for i, _ in items], np.int64), per)
        one, two = np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)
        for n in np.unique(size):
            of = size == n
            one[of] = sequence_hash(words.hash, int(n))[at[of]]
            two[of] = sequence_hash(mix(words.hash ^ np.uint64(0xA5A5A5A55A5A5A5A)), int(n))[at[of]]
        by = np.lexsort((item, at, two, one, size))
        at, size, item, one, two = at[by], size[by], item[by], one[by], two[by]
        new = np.ones(len(at), bool)
        new[1:] = (size[1:] != size[:-1]) | (one[1:] != one[:-1]) | (two[1:] != two[:-1])
        self.at, self.size = at[new], size[new]
        # window number and item of every owner, each pair once; owned[w] : owned[w + 1] are window w's
        owners = np.unique((np.cumsum(new) - 1) * max(len(self.ids), 1) + item)
        self.owner = owners % max(len(self.ids), 1)
        self.owned = np.searchsorted(owners // max(len(self.ids), 1), np.arange(len(self.at) + 1))
        self.tokens: dict[int, np.ndarray] = {}  # shingle length -> its distinct hashes
        self.prefix: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for k, (of, hashes) in self._shingles().items():
            spread = self.size[of] - k + 1
            self.tokens[k] = np.unique(hashes[np.repeat(self.at[of], spread) + _ramp(spread)])

    def _shingles(self) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """Shingle length -> (the windows that use it, the hash of the shingle at every word)."""
        lengths = np.minimum(self.size, self.shingle)
        return {int(k): (np.flatnonzero(lengths == k), sequence_hash(self.words.hash, int(k))) for k in np.unique(lengths)}

    def order(self, tokens: np.ndarray, counts: np.ndarray) -> None:
        """Choose every window's rarest shingle; ties go to the earlier one. tokens ascend; those not listed occur nowhere."""
        for k, (of, hashes) in self._shingles().items():
            rare, least = np.zeros(len(of), np.int64), np.full(len(of), np.iinfo(np.int64).max)
            for j in range(int((self.size[of] - k).max(initial=0)) + 1):
                has = self.size[of] - k >= j
                asked = hashes[self.at[of[has]] + j]
                n = np.zeros(len(asked), np.int64)
                if len(tokens):
                    spot = np.minimum(np.searchsorted(tokens, asked), len(tokens) - 1)
                    n = np.where(tokens[spot] == asked, counts[spot], 0)
                lower = n < least[has]
                rare[np.flatnonzero(has)[lower]], least[np.flatnonzero(has)[lower]] = j, n[lower]
            token = hashes[self.at[of] + rare]
            by = np.argsort(token, kind="stable")
            self.prefix[k] = (token[by], of[by], rare[by])


def _ramp(sizes: np.ndarray) -> np.ndarray:
    """0 .. size - 1 for each size in turn."""
    ends = np.cumsum(sizes)
    return np.arange(int(ends[-1]) if len(ends) else 0) - np.repeat(ends - sizes, sizes)


def _same(a: Words, at_a: np.ndarray, b: Words, at_b: np.ndarray, size: np.ndarray, most: int = 4_000_000) -> np.ndarray:
    """Whether the runs of `size` words at at_a in a and at at_b in b are equal: hashes first, then lengths, then bytes."""
    ok = np.ones(len(size), bool)
    for j in range(int(size.max(initial=0))):
        left = np.flatnonzero(ok & (size > j))
        ok[left] = a.hash[at_a[left] + j] == b.hash[at_b[left] + j]
    left = np.flatnonzero(ok)
    length = a.end[at_a[left] + size[left] - 1] - a.start[at_a[left]]
    part = np.cumsum(length) // most
    for p in np.unique(part):
        here = left[part == p]
        wa, wb = (np.repeat(x[here], size[here]) + _ramp(size[here]) for x in (at_a, at_b))
        chars = a.end[wa] - a.start[wa]
        good = np.logical_and.reduceat(chars == b.end[wb] - b.start[wb], np.cumsum(size[here]) - size[here])
        keep = np.repeat(good, size[here])
        wa, wb, chars = wa[keep], wb[keep], chars[keep]
        if len(wa):
            same = a.low[np.repeat(a.start[wa], chars) + _ramp(chars)] == b.low[np.repeat(b.start[wb], chars) + _ramp(chars)]
            word = np.logical_and.reduceat(same, np.cumsum(chars) - chars)
            good[good] = np.logical_and.reduceat(word, np.cumsum(size[here[good]]) - size[here[good]])
        ok[here] = good
    return ok


def _runs(words: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, word index) of each k-word shingle that stays inside one text."""
    h = sequence_hash(words.hash, k)
    if not len(h):
        return h, np.zeros(0, np.int64)
    last = np.searchsorted(words.first, np.arange(len(h)), "right")
    inside = np.arange(len(h)) + k <= words.first[np.minimum(last, words.rows)]
    at = np.flatnonzero(inside)
    return h[at], at


def _member(sorted_keys: np.ndarray, h: np.ndarray) -> np.ndarray:
    at = np.minimum(np.searchsorted(sorted_keys, h), len(sorted_keys) - 1)
    return sorted_keys[at] == h


def _sieve(keys: np.ndarray) -> np.ndarray:
    """A bitmap over 22 hash bits: most foreign shingles fall out at one lookup."""
    bits = np.zeros(1 << 22, bool)
    bits[(keys >> np.uint64(42)).astype(np.int64)] = True
    return bits


def token_counts(docs: DataFrame, block: Block, text_col: str) -> tuple[np.ndarray, np.ndarray]:
    """(tokens, counts): how often each shingle of the block occurs in all documents; at most one row per shingle comes back."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sieves = {k: _sieve(v) for k, v in block.tokens.items()}
        for b in batches:
            data, offsets = utf8(b.column(0))
            for lo, hi in slices(offsets):
                w = Words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], ALNUM)
                for k, keys in block.tokens.items():
                    h, _ = _runs(w, k)
                    h = h[sieves[k][(h >> np.uint64(42)).astype(np.int64)]]
                    if len(h):
                        tokens, n = np.unique(h[_member(keys, h)], return_counts=True)
                        yield pa.RecordBatch.from_arrays([pa.array(tokens.view(np.int64)), pa.array(n.astype(np.int64))], ["token", "n"])

    counted = docs.select(F.col(text_col).cast("string")).mapInArrow(run, "token bigint, n bigint")
    got = counted.groupBy("token").agg(F.sum("n").alias("n")).toPandas()
    tokens, counts = got["token"].to_numpy(np.int64).view(np.uint64), got["n"].to_numpy(np.int64)
    by = np.argsort(tokens)
    return tokens[by], counts[by]


def hits(words: Words, block: Block, sieves: dict[int, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hit flag of every word, rows, item numbers) after exact comparison; each (row, item) once, in order."""
    edge = np.zeros(len(words.start) + 1, np.int64)
    found = [np.zeros(0, np.int64)]
    n_ids = max(len(block.ids), 1)
    for k, (keys, window, offset) in block.prefix.items():
        h, at = _runs(words, k)
        near = sieves[k][(h >> np.uint64(42)).astype(np.int64)]
        h, at = h[near], at[near]
        lo = np.searchsorted(keys, h, "left")
        n = np.searchsorted(keys, h, "right") - lo
        slot = np.repeat(lo, n) + _ramp(n)
        start, win = np.repeat(at, n) - offset[slot], window[slot]
        size = block.size[win]
        row = np.searchsorted(words.first, np.repeat(at, n), "right") - 1
        fits = (start >= words.first[row]) & (start + size <= words.first[row + 1])
        start, win, size, row = start[fits], win[fits], size[fits], row[fits]
        same = _same(words, start, block.words, block.at[win], size)
        start, win, size, row = start[same], win[same], size[same], row[same]
        np.add.at(edge, start, 1)
        np.add.at(edge, start + size, -1)
        many = block.owned[win + 1] - block.owned[win]
        found.append(np.unique(np.repeat(row, many) * n_ids + block.owner[np.repeat(block.owned[win], many) + _ramp(many)]))
    pairs = np.unique(np.concatenate(found))
    return np.cumsum(edge[:-1]) > 0, pairs // n_ids, pairs % n_ids


def _blocks(benchmark: DataFrame, id_col: str, text_col: str, window: int, shingle: int, block_words: int) -> Iterator[Block]:
    """The benchmark block by block, read as far as the block goes; one empty block if there is nothing."""
    rows = benchmark.select(F.coalesce(F.col(id_col).cast("string"), F.lit("null")).alias("i"), F.col(text_col).cast("string").alias("t")).where("t is not null")
    items: list[tuple[str, str]] = []
    size, made = 0, False
    for r in rows.toLocalIterator():
        items.append((r["i"], r["t"]))
        size += len(r["t"]) // 6 + 1
        if size > block_words:
            yield Block(items, window, shingle)
            items, size, made = [], 0, True
    if items or not made:
        yield Block(items, window, shingle)


def find(block: Block, text: Column) -> Column:
    """struct<n_words, spans, items>: hit spans (first word, length) and item ids of one block, per text."""

    @F.pandas_udf("n_words bigint, spans array<struct<at: bigint, n: bigint>>, items array<string>")
    def contamination(texts: pd.Series) -> pd.DataFrame:
        sieves = {k: _sieve(p[0]) for k, p in block.prefix.items()}
        data, offsets = utf8(pa.array(texts, pa.large_string(), from_pandas=True))
        n, spans, items = [], [], []
        for lo, hi in slices(offsets):
            w = Words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], ALNUM)
            flag, row, item = hits(w, block, sieves)
            n.extend(w.count().tolist())
            ends = np.searchsorted(row, np.arange(hi - lo + 1))
            for r in range(hi - lo):
                items.append(sorted(block.ids[i] for i in item[ends[r] : ends[r + 1]]))
                f = np.flatnonzero(np.diff(np.concatenate([[False], flag[w.first[r] : w.first[r + 1]], [False]]).astype(np.int8)))
                spans.append([{"at": int(a), "n": int(b - a)} for a, b in zip(f[::2], f[1::2], strict=True)])
        return pd.DataFrame({"n_words": n, "spans": spans, "items": items})

    return contamination(text.cast("string"))


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, shingle: int = SHINGLE, block_words: int = BLOCK_WORDS) -> DataFrame:
    """docs with one column more, `hit`: struct<n_words, n_hit, spans, items>; no row is lost or doubled."""
    blocks = _blocks(benchmark, item_col, item_text, window, shingle, block_words)
    covered = lambda spans: F.aggregate(spans, F.lit(0).cast("long"), lambda acc, s: acc + s["n"])

    def ordered(b: Block) -> Block:
        if b.tokens:
            b.order(*token_counts(docs, b, text_col))
        return b

    block, more = ordered(next(blocks)), next(blocks, None)
    if more is None:
        out = docs.withColumn("hit", find(block, F.col(text_col)))
        return out.withColumn("hit", F.struct("hit.n_words", covered(F.col("hit.spans")).alias("n_hit"), "hit.spans", F.array_sort("hit.items").alias("items")))
    parts = []
    key = [F.col(id_col).alias("k1"), F.xxhash64(text_col).alias("k2")]
    while block is not None:  # of each block only its hits are kept
        one = docs.select(*key, find(block, F.col(text_col)).alias("h")).where(F.size("h.spans") > 0)
        parts.append(written(one.select("k1", "k2", F.explode("h.spans").alias("s"), F.col("h.items").alias("items")).distinct()))
        block, more = ordered(more) if more is not None else None, next(blocks, None)
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    # overlapping spans of different blocks are merged by a running maximum of their ends
    merged = every.groupBy("k1", "k2").agg(F.array_sort(F.collect_set("s")).alias("s"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"))
    zero = F.array().cast("array<struct<at: bigint, n: bigint>>")

    def add(acc: Column, s: Column) -> Column:
        last = F.element_at(acc, -1)
        joins = (F.size(acc) > 0) & (s["at"] <= last["at"] + last["n"])
        grown = F.struct(last["at"].alias("at"), (F.greatest(last["at"] + last["n"], s["at"] + s["n"]) - last["at"]).alias("n"))
        return F.when(joins, F.concat(F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(0))), F.array(grown))).otherwise(F.concat(acc, F.array(s)))

    merged = merged.select(F.col("k1").alias("__k1"), F.col("k2").alias("__k3"), F.aggregate("s", zero, add).alias("__spans"), F.col("items").alias("__items"))
    bare = find(Block([], window, shingle), F.col(text_col))
    named = docs.withColumn("__k2", F.xxhash64(text_col)).withColumn("__h", bare)
    met = named.join(merged, F.col(id_col).eqNullSafe(F.col("__k1")) & (F.col("__k2") == F.col("__k3")), "left")
    spans = F.coalesce("__spans", zero)
    hit = F.struct(F.col("__h.n_words").alias("n_words"), covered(spans).alias("n_hit"), spans.alias("spans"), F.coalesce("__items", F.array().cast("array<string>")).alias("items"))
    return met.select(*[docs[c] for c in docs.columns], hit.alias("hit"))


def is_contaminated(hit: Column) -> Column:
    return (hit["n_hit"] > 0) & (20 * hit["n_hit"] >= hit["n_words"])


def op3_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    """Benchmark windows inside every whole document (contract of operator 3)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    h = F.col("hit")
    return out.select(
        "doc_id", h["n_words"].alias("n_words"), h["n_hit"].alias("n_hit"), F.size(h["items"]).cast("long").alias("n_items"),
        F.sha2(F.array_join(h["items"], ","), 256).alias("items_sha256"), is_contaminated(h).alias("contaminated"),
    )


_WORDS = r"coalesce(regexp_extract_all(translate({text}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []::VARCHAR[])"
#: Every run of words of a window's length in every document, looked up among the windows.
OP3_SQL = f"""WITH i AS (SELECT coalesce(CAST(item_id AS VARCHAR), 'null') AS item, {_WORDS.format(text='text')} AS w FROM benchmark),
win AS (SELECT DISTINCT item, least(len(w), {WINDOW}) AS n, array_to_string(w[p.range:p.range + least(len(w), {WINDOW}) - 1], ' ') AS said FROM i, range(1, 100000) p WHERE len(w) > 0 AND p.range <= len(w) - least(len(w), {WINDOW}) + 1),
d AS (SELECT doc_id, {_WORDS.format(text='text')} AS w FROM documents),
run AS (SELECT doc_id, n, p, array_to_string(w[p:p + n - 1], ' ') AS said FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, (SELECT DISTINCT n FROM win))),
hit AS (SELECT r.doc_id, r.n, r.p, x.item FROM run r JOIN win x ON x.n = r.n AND x.said = r.said),
cov AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + n)) AS q FROM hit) GROUP BY doc_id),
who AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hit) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN cov USING (doc_id) LEFT JOIN who USING (doc_id)"""


def by_hand(texts: list[str | None], items: list[tuple[object, str | None]], window: int = WINDOW) -> list[tuple[int, int, int, str, bool]]:
    """The same judgement by plain search, for tests."""
    import re

    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    fold = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    split = lambda t: word.findall((t or "").translate(fold))
    wins: dict[tuple[str, ...], set[str]] = {}
    for i, t in items:
        said = split(t)
        n = min(window, len(said))
        for p in range(len(said) - n + 1 if n else 0):
            wins.setdefault(tuple(said[p : p + n]), set()).add("null" if i is None else str(i))
    sizes = {len(w) for w in wins}
    out = []
    for t in texts:
        said = split(t)
        hit, who = set(), set()
        for n in sizes:
            for p in range(len(said) - n + 1):
                if tuple(said[p : p + n]) in wins:
                    hit.update(range(p, p + n))
                    who |= wins[tuple(said[p : p + n])]
        out.append((len(said), len(hit), len(who), hashlib.sha256(",".join(sorted(who)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(said)))
    return out
