"""MinHash near-duplicates by an inverted join on signature coordinates.

1. Every whole text becomes its set of k-word shingles (64-bit hashes) and a signature
   of `coords` coordinates, each made of `WIDTH` minima: two sets of similarity s agree on one with
   chance s**WIDTH, so unrelated texts that share common word pairs hardly ever meet, however
   many there are. Texts with equal sets are one class, numbered when the classes are written; only classes go on.
2. Each class is posted under its (coordinate, value) pairs. A pair held by one class
   alone is no posting. Two classes that reach the similarity agree on at least
   `matches` coordinates but for a chance of about 1e-6 a pair (48 coordinates of 2, 15 matches,
   0.8), so a class with fewer shared postings is skipped, and of the others only the
   rarest (shared - matches + 1) postings are kept: the prefix. Frequent
   postings fall behind the prefix, and any qualifying pair still meets in one.
3. Within a posting classes first meet a few centres (the most typical class, judged by
   how frequent its values are, and the smallest id): linear in the posting's length.
   Agreement on `matches` coordinates is counted on the signatures and survivors are
   confirmed on the full shingle sets. Confirmed links give components.
4. Classes outside their posting's largest component are then tried against a few, and a few more, random
   members of it, the nearest first: linear again, and enough for most. Once no posting holds two components
   nothing is left to try: components only grow, so the passes to come are left out.
5. Pairs of one posting that are still in different components are compared exhaustively, inside
   the join and then on full sets, each pair once. No pair inside a component is made. A large posting is
   dealt into blocks of about `BLOCK` classes, and each pair of blocks is a join key of its own.
Between the passes the driver lets go of what finished jobs have left in it.
Every comparison first uses a parity bitmap of the full sets, whose differing bits never exceed the symmetric
difference: an exact bound, so of the pairs that can't be linked hardly any leaves a join.
Joins whose sides all grow with the table (postings, bitmaps) are merge joins at every size, so the plan is the same one however many texts there are.

Defined results: null or wordless texts have an empty set, link with nothing and are their
own class; a text of fewer than k words is one shingle; the classes of rows that share a doc_id are in one
component (links through any of their texts hold for all); a null doc_id joins no classes and never represents a class that has
another id; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import release, rows_within, scratch, written
from routeatlas.llm.words import NONBLANK, Words, mix, shingle_sets, slices, utf8
from routeatlas.operators.components import connected_components
from routeatlas.sources.tables import BROADCAST_ROWS

COORDS, MATCHES, WIDTH = 48, 15, 2
#: Classes of one posting that the exhaustive pass compares under one join key.
BLOCK = 4096


def _signers(coords: int) -> tuple[np.ndarray, np.ndarray]:
    seeds = mix(np.arange(1, 2 * coords + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return seeds[:coords] | np.uint64(1), seeds[coords:]


def _set_ids(s: np.ndarray) -> tuple[int, int]:
    """Two independent 64-bit digests of a set of hashes."""
    one = mix(s + np.uint64(0x632BE59BD9B4E019)).sum(dtype=np.uint64)
    two = np.bitwise_xor.reduce(mix(s ^ np.uint64(0x8CB92BA72F3D8DD7))) if len(s) else 0
    return int(np.uint64(one).astype(np.int64)), int(np.uint64(two).astype(np.int64))


def sign(docs: DataFrame, k: int, coords: int, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, text_hash, n, h1, h2, sig): set size, set digests and the minima as int32 coordinates."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mul, add = _signers(coords * WIDTH)
        for b in batches:
            data, offsets = utf8(b.column(2))
            for lo, hi in slices(offsets):
                w = Words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], NONBLANK)
                n = np.zeros(hi - lo, np.int64)
                h1, h2 = np.zeros(hi - lo, np.int64), np.zeros(hi - lo, np.int64)
                sig = np.zeros((hi - lo, coords), np.int32)
                for i, s in enumerate(shingle_sets(w, k)):
                    n[i] = len(s)
                    if len(s):
                        h1[i], h2[i] = _set_ids(s)
                        low = np.full(coords * WIDTH, np.iinfo(np.uint64).max, np.uint64)
                        for at in range(0, len(s), 4096):
                            np.minimum(low, (s[at : at + 4096, None] * mul + add).min(axis=0), out=low)
                        both = mix(low.reshape(coords, WIDTH)) * np.arange(1, 2 * WIDTH, 2, dtype=np.uint64)
                        sig[i] = (mix(both.sum(axis=1, dtype=np.uint64)) >> np.uint64(32)).astype(np.uint32).view(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, (hi - lo) * coords + 1, coords, dtype=np.int32)), pa.array(sig.reshape(-1)))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), b.column(1).slice(lo, hi - lo), pa.array(n), pa.array(h1), pa.array(h2), lists], ["doc_id", "text_hash", "n", "h1", "h2", "sig"])

    kind = docs.schema[id_col].dataType.simpleString()
    text = F.col(text_col).cast("string")
    picked = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("text_hash"), text.alias("text"))
    return picked.mapInArrow(run, f"doc_id {kind}, text_hash bigint, n bigint, h1 bigint, h2 bigint, sig array<int>")


def prefix_postings(classes: DataFrame, coords: int, matches: int) -> DataFrame:
    """(token, node, size, typical): each class under its rarest shared postings."""
    posted = classes.select("node", F.posexplode("sig").alias("at", "value")).select("node", F.xxhash64("at", "value").alias("token"))
    shared = posted.groupBy("token").agg(F.count(F.lit(1)).alias("freq")).where("freq > 1")
    met = posted.join(shared.hint("merge"), "token")
    kept = met.groupBy("node").agg(
        F.array_sort(F.collect_list(F.struct("freq", "token"))).alias("all"), F.sum(F.log2("freq")).alias("typical")
    ).where(F.size("all") >= matches)
    first = F.expr(f"slice(all, 1, size(all) - {matches - 1})")
    return kept.select("node", "typical", F.explode(F.transform(first, lambda p: p["token"])).alias("token"))


def candidate_texts(docs: DataFrame, nodes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(node, text), one row a class that has any posting: what all confirmations read. nodes: (node, doc_id, text_hash) of a row of each class."""
    text = F.col(text_col).cast("string")
    found = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("text_hash"), text.alias("text")).join(nodes, ["doc_id", "text_hash"]).select("node", "text")
    found = written(found)
    # only rows equal in id and text can give a class two rows
    return found if found.count() == nodes.count() else written(found.dropDuplicates(["node"]))


def _shared_ids(rows: DataFrame) -> DataFrame:
    """Pairs (a, b) of classes that have a doc_id in common: each of an id's classes with the least of them."""
    many = rows.where("doc_id is not null and node is not null").groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("b")).where("a <> b")
    return rows.join(many.select("doc_id", "a"), "doc_id").where("node > a").select("a", F.col("node").alias("b")).distinct()


def odd_sketches(texts: DataFrame, k: int) -> DataFrame:
    """(node, odd, fold): a parity bitmap of each candidate's shingles, 64 longs, and the same folded to 8.

    Bit i is the parity of the shingles that hash to i. Where two bitmaps differ, some shingle is in one set only, so the
    number of differing bits never exceeds the symmetric difference: a pair whose bitmaps differ too much can't be similar.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offsets = utf8(b.column(1))
            for lo, hi in slices(offsets):
                w = Words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], NONBLANK)
                bits = np.zeros((hi - lo, 4096), np.uint8)
                for i, x in enumerate(shingle_sets(w, k)):
                    bits[i] = np.bincount((x >> np.uint64(52)).astype(np.int64), minlength=4096) & 1
                longs = np.packbits(bits, axis=1).view(np.int64).reshape(-1)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, (hi - lo) * 64 + 1, 64, dtype=np.int32)), pa.array(longs))
                fold = np.bitwise_xor.reduce(longs.reshape(-1, 8, 8), axis=1).reshape(-1)
                folds = pa.ListArray.from_arrays(pa.array(np.arange(0, (hi - lo) * 8 + 1, 8, dtype=np.int32)), pa.array(fold))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), lists, folds], ["node", "odd", "fold"])

    kind = texts.schema["node"].dataType.simpleString()
    return texts.select("node", "text").mapInArrow(run, f"node {kind}, odd array<bigint>, fold array<bigint>")


def _apart(x: Column, y: Column) -> Column:
    """At how many bits two sketches differ: a lower bound of the symmetric difference."""
    return F.aggregate(F.zip_with(x, y, lambda p, q: F.bit_count(p.bitwiseXOR(q))), F.lit(0), lambda acc, v: acc + v)


def _quick(na: Column, nb: Column, folds: tuple[Column, Column], similarity: float) -> Column:
    """Whether two sets can be similar enough by their sizes and the folded bitmaps: exact bounds."""
    need = round(100 * similarity)
    apart = sum((F.bit_count(F.get(folds[0], F.lit(i)).bitwiseXOR(F.get(folds[1], F.lit(i)))) for i in range(8)), F.lit(0))
    return (F.least(na, nb) * 100 >= F.greatest(na, nb) * need) & ((100 + need) * apart <= (100 - need) * (na + nb))


def _may_reach(na: Column, nb: Column, odds: tuple[Column, Column], similarity: float) -> Column:
    """The same by the full bitmaps."""
    need = round(100 * similarity)
    return (100 + need) * _apart(*odds) <= (100 - need) * (na + nb)


def _agreement(x: Column, y: Column) -> Column:
    return F.size(F.filter(F.zip_with(x, y, lambda p, q: p == q), lambda t: t))


def _compared(pairs: DataFrame, classes: DataFrame, matches: int, similarity: float) -> DataFrame:
    """pairs that may reach the similarity and agree on enough coordinates, with how far apart they are at least."""
    side = lambda c, *cols: classes.select(F.col("node").alias(c), *[F.col(x).alias(f"{x}_{c}") for x in cols])
    # sizes and folded bitmaps first: few pairs go on to carry the full bitmaps and signatures
    quick = _quick(F.col("n_a"), F.col("n_b"), (F.col("fold_a"), F.col("fold_b")), similarity)
    met = pairs.join(side("a", "n", "fold"), "a").join(side("b", "n", "fold"), "b").where(quick).drop("fold_a", "fold_b")
    near = _may_reach(F.col("n_a"), F.col("n_b"), (F.col("odd_a"), F.col("odd_b")), similarity) & (_agreement(F.col("sig_a"), F.col("sig_b")) >= matches)
    met = met.join(side("a", "odd", "sig").hint("merge"), "a").join(side("b", "odd", "sig").hint("merge"), "b").where(near)
    return met.select(*pairs.columns, (_apart(F.col("odd_a"), F.col("odd_b")) / (F.col("n_a") + F.col("n_b"))).alias("apart"))


def agreeing(pairs: DataFrame, classes: DataFrame, matches: int, similarity: float) -> DataFrame:
    """The pairs (a, b) that pass the length bound and agree on enough coordinates."""
    return _compared(pairs, classes, matches, similarity).select("a", "b")


def _mixed(posts: DataFrame, member: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(labelled postings of the tokens that still hold several components, each such token's most frequent component)."""
    labelled = written(posts.join(member, "node", "left").select("token", "node", "typical", F.coalesce("component", "node").alias("comp")))
    sizes = labelled.groupBy("token", "comp").agg(F.count(F.lit(1)).alias("m"))
    big = sizes.groupBy("token").agg(F.max_by("comp", F.struct("m", -F.col("comp"))).alias("big"), F.count(F.lit(1)).alias("comps")).where("comps > 1").select("token", "big")
    return labelled, written(big)


def _outsiders(labelled: DataFrame, big: DataFrame, centres: int, turn: int, tokens: int = 4) -> DataFrame:
    """Pairs (a, b, x) of a class x outside its posting's largest component and a few centres of that posting.

    Centres are random members of the largest component and, of the others, the most typical one and random ones (so a
    second group in the same posting gathers, too). Linear in the postings. What it misses is left to the exhaustive pass.
    """
    met = labelled.join(big, "token").withColumn("inside", F.col("comp") == F.col("big"))
    draw = F.xxhash64("node", F.lit(turn))
    w = W.partitionBy("token", "inside").orderBy(draw)
    inner = met.withColumn("r", F.row_number().over(w)).where(F.col("r") <= centres).select("token", F.col("node").alias("y"), F.col("comp").alias("cy"))
    lead = met.where(~F.col("inside")).groupBy("token").agg(F.max_by(F.struct("node", "comp"), F.struct("typical", -F.col("node"))).alias("m")).select("token", F.col("m.node").alias("y"), F.col("m.comp").alias("cy"))
    v = W.partitionBy("node").orderBy(F.xxhash64("token", F.lit(turn)))
    outer = met.where(~F.col("inside")).withColumn("r", F.row_number().over(v)).where(F.col("r") <= tokens).select("token", F.col("node").alias("x"), F.col("comp").alias("cx"))
    pairs = outer.join(inner.unionByName(lead), "token").where("cx <> cy")
    return pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "x").distinct()


def agreeing_best(pairs: DataFrame, classes: DataFrame, tried: DataFrame, matches: int, similarity: float, best: int = 3) -> DataFrame:
    """Of the pairs of each x that weren't tried, the few that are least apart."""
    met = _compared(pairs.join(tried, ["a", "b"], "left_anti"), classes, matches, similarity)
    w = W.partitionBy("x").orderBy("apart", "a", "b")
    return met.withColumn("r", F.row_number().over(w)).where(F.col("r") <= best).select("a", "b").distinct()


def _all_between(labelled: DataFrame, big: DataFrame, classes: DataFrame, tried: DataFrame, matches: int, similarity: float) -> DataFrame:
    """Every untried pair of one posting and two components that agrees on enough coordinates."""
    left = labelled.join(big.select("token"), "token")
    # blocks of a posting: a row meets every block, its own included, under the unordered pair of the two
    blocks = left.groupBy("token").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    left = left.select("token", "node", "comp").join(blocks, "token").join(classes.select("node", "n", "fold"), "node").withColumn("own", F.pmod(F.xxhash64(F.lit(31), "node"), F.col("blocks")).cast("int"))
    left = written(left)
    left = left.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    left = left.withColumns({"lo": F.least("own", "other"), "hi": F.greatest("own", "other")})
    x, y = (left.select("token", "lo", "hi", *[F.col(c).alias(f"{c}_{s}") for c in ("node", "comp", "own", "n", "fold")]) for s in "xy")
    on = (x["token"] == y["token"]) & (x["lo"] == y["lo"]) & (x["hi"] == y["hi"]) & ((x["lo"] == x["hi"]) | (F.col("own_x") != F.col("own_y")))
    on = on & (F.col("node_x") < F.col("node_y")) & (F.col("comp_x") != F.col("comp_y"))
    met = x.join(y, on & _quick(F.col("n_x"), F.col("n_y"), (F.col("fold_x"), F.col("fold_y")), similarity))
    pairs = met.select(F.col("node_x").alias("a"), F.col("node_y").alias("b")).distinct().join(tried, ["a", "b"], "left_anti")
    return agreeing(written(pairs), classes, matches, similarity)


def confirm(pairs: DataFrame, texts: DataFrame, k: int, similarity: float) -> DataFrame:
    """The pairs whose full shingle sets reach the similarity, compared in integers."""
    need = round(100 * similarity)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sides = [utf8(b.column(c)) for c in (2, 3)]
            together = sides[0][1] + sides[1][1]
            for lo, hi in slices(together):
                sets = []
                for data, offsets in sides:
                    w = Words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], NONBLANK)
                    sets.append(list(shingle_sets(w, k)))
                ok = np.zeros(hi - lo, bool)
                for i, (x, y) in enumerate(zip(*sets, strict=True)):
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    ok[i] = bool(both) and 100 * both >= need * (len(x) + len(y) - both)
                part = b.slice(lo, hi - lo).filter(pa.array(ok))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1)], ["a", "b"])

    kind = texts.schema["node"].dataType.simpleString()
    nodes = written(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct())
    if rows_within(nodes, BROADCAST_ROWS):
        # few texts are asked for: the others aren't shuffled
        texts = texts.join(F.broadcast(nodes), "node", "left_semi")
    met = pairs.join(texts.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a")
    met = met.join(texts.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b").select("a", "b", "ta", "tb")
    return met.mapInArrow(run, f"a {kind}, b {kind}")


def _joined(member: DataFrame, links: DataFrame) -> DataFrame:
    """Components after more links: only the components that these links join are worked on."""
    side = lambda c: member.select(F.col("node").alias(c), F.col("component").alias(f"c{c}"))
    ends = links.join(side("a"), "a", "left").join(side("b"), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))
    above = connected_components(ends.where("a <> b").distinct())
    known = member.unionByName(above.select("node", F.col("node").alias("component")).join(member.select("node"), "node", "left_anti"))
    top = above.select(F.col("node").alias("component"), F.col("component").alias("top"))
    return written(known.join(top, "component", "left").select("node", F.coalesce("top", "component").alias("component")))


def near_duplicates(
    docs: DataFrame, k: int = 5, similarity: float = 0.8, coords: int = COORDS, matches: int = MATCHES, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (smallest doc_id reachable), kept, links (confirmed, of its class)."""
    with scratch(docs.sparkSession) as keep:
        signed = written(sign(docs, k, coords, id_col, text_col))
        classes = signed.where("n > 0 and doc_id is not null").groupBy("h1", "h2", "n").agg(F.min(F.struct("doc_id", "text_hash")).alias("least"), F.first("sig").alias("sig"))
        # numbers are unique in the written table, which alone is read from here on
        classes = written(classes.select("h1", "h2", "n", "least.doc_id", "least.text_hash", "sig", F.monotonically_increasing_id().alias("node")))
        worded = signed.where("n > 0").select("doc_id", "n", "h1", "h2").join(classes.select("h1", "h2", "n", "node"), ["h1", "h2", "n"], "left")
        rows = written(worded.select("doc_id", "n", "node").unionByName(signed.where("n = 0").select("doc_id", "n", F.lit(None).cast("long").alias("node"))))
        posts = written(prefix_postings(classes, coords, matches))
        nodes = written(classes.select("node", "doc_id", "text_hash", "n", "sig").join(posts.select("node").distinct().hint("merge"), "node"))
        texts = candidate_texts(docs, nodes.select("node", "doc_id", "text_hash"), id_col, text_col)
        cands = written(nodes.select("node", "n", "sig").join(odd_sketches(texts, k).hint("merge"), "node"))

        centre = posts.groupBy("token").agg(F.max_by("node", F.struct("typical", -F.col("node"))).alias("c1"), F.min("node").alias("c2"), F.count(F.lit(1)).alias("m")).where("m > 1")
        star = posts.join(centre, "token").select("node", F.explode(F.array("c1", "c2")).alias("c")).where("node <> c")
        star = star.select(F.least("node", "c").alias("a"), F.greatest("node", "c").alias("b")).distinct()
        tried = written(agreeing(star, cands, matches, similarity))
        links = written(confirm(tried, texts, k, similarity))

        release(docs.sparkSession)
        member = connected_components(links.unionByName(_shared_ids(rows)))
        for turn, centres in enumerate((2, 6, None)):
            release(docs.sparkSession)
            labelled, big = _mixed(posts, member)
            if big.isEmpty():
                break
            if centres:
                fresh = written(agreeing_best(_outsiders(labelled, big, centres, turn), cands, tried, matches, similarity))
            else:
                fresh = written(_all_between(labelled, big, cands, tried, matches, similarity))
            if fresh.isEmpty():
                continue
            tried = written(tried.unionByName(fresh)) if centres else tried
            fresh = written(confirm(fresh, texts, k, similarity))
            release(docs.sparkSession)
            if not fresh.isEmpty():
                links, member = links.unionByName(fresh), _joined(member, fresh)
        release(docs.sparkSession)

        links = links.distinct()
        degree = links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("links"))
        first = classes.select("node", "doc_id")
        reps = member.join(first, "node").groupBy("component").agg(F.min("doc_id").alias("rep"))
        found = first.join(member, "node", "left").join(reps, "component", "left").join(degree, "node", "left")
        found = found.select("node", F.coalesce("rep", "doc_id").alias("rep"), F.coalesce("links", F.lit(0)).cast("long").alias("links"))
        known = rows.where("node is not null").join(found, "node").select("doc_id", "n", "rep", "links")
        out = known.unionByName(rows.where("node is null").select("doc_id", "n", F.col("doc_id").alias("rep"), F.lit(0).cast("long").alias("links")))
        return keep(out.select("doc_id", F.col("n").alias("n_shingles"), F.col("rep").alias("component_id"), F.col("doc_id").eqNullSafe(F.col("rep")).alias("kept"), "links"))


def op9_minhash_neardup(spark, sf_dir: str) -> DataFrame:
    """Two-word shingles at 0.8 over all documents (contract of operator 9)."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), k=2).drop("links")


#: All pairs of distinct sets of like size, whole sets intersected.
OP9_SQL = r"""WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) >= 2 THEN list_transform(range(1, len(w)), lambda p: w[p] || ' ' || w[p + 1]) ELSE w END)) AS s FROM d),
c AS (SELECT s, min(doc_id) AS a FROM s WHERE len(s) > 0 GROUP BY s),
p AS (SELECT x.a, y.a AS b, len(list_intersect(x.s, y.s)) AS k, len(x.s) + len(y.s) AS n FROM c x JOIN c y ON x.a < y.a AND 100 * least(len(x.s), len(y.s)) >= 80 * greatest(len(x.s), len(y.s))),
l AS (SELECT a, b FROM p WHERE 100 * k >= 80 * (n - k) UNION SELECT b, a FROM p WHERE 100 * k >= 80 * (n - k)),
r(a, b) AS (SELECT a, a FROM c UNION SELECT r.a, l.b FROM r JOIN l ON l.a = r.b),
m AS (SELECT a, min(b) AS root FROM r GROUP BY a)
SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, coalesce(m.root, s.doc_id) AS component_id, coalesce(m.root, s.doc_id) = s.doc_id AS kept FROM s LEFT JOIN c ON c.s = s.s LEFT JOIN m ON m.a = c.a"""
