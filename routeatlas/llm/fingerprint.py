"""Document fingerprints as Merkle trees over phrases, paragraphs and sections (DataFrame functions only).

A text's paragraphs are its lines. A paragraph's node is the SHA-256 of the whole paragraph; a section is a run of
paragraphs that ends with one whose node starts with the digit 0 (so boundaries depend on content and an edit moves
none but its own) and its node is the SHA-256 of its paragraphs' nodes; the root is that of the
sections' nodes. Equal roots mean equal texts; unequal roots are followed down the differing branches
(`differing`). The leaves below a paragraph are its phrases: runs of up to four words from a sentence's
start, hashed to 32 bits. A run of more than 64 characters without a blank is cut into words of 64.

The fingerprint is text of bounded detail: the root, a colon, for each section 12 hex digits of its node and 4 of its
number of leaves (at most 65,535 count), a colon, and a sketch of the leaves: the SKETCH smallest distinct hashes
of six hex digits. Two fingerprints are compared from the top: equal roots have likeness 1; else the
leaves under equal sections are certainly in common, and what unequal sections still share is estimated from the
sketches. The likeness is the larger of twice the certain leaves over the leaves of both and the sketches' estimate of the same
measure over sets; 0 if neither text has a leaf. With up to SKETCH distinct leaves on either side the sketch holds all and the estimate is exact.

Neighbours in id order are found without a global sort of texts: ids (with a hash of the text) alone are range-partitioned, which
gives the first of each cell; a row's cell is looked up among them, each cell is sorted alone, and the first row of each cell is
also given to the cell before it. Any type of id that has an order will do, however unevenly ids are spread.

Defined results: null is the empty text; an empty text is one empty paragraph; repeated ids are ordered by a hash of the text, then text;
a null id comes before all others; one row is its own next; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

ROWS_PER_CELL = 500
MOST_CELLS = 65_536
SKETCH = 64


def paragraphs(text: Column) -> Column:
    return F.split(text, "\n", -1)


def paragraph_nodes(text: Column) -> Column:
    return F.transform(paragraphs(text), lambda p: F.sha2(p, 256))


def section_nodes(nodes: Column) -> Column:
    """Each section's node, from the paragraphs' nodes in order."""
    runs = F.split(F.array_join(nodes, ","), r"(?<=(?:^|,)0[0-9a-f]{63}),", -1)
    return F.transform(runs, lambda r: F.sha2(r, 256))


def root(sections: Column) -> Column:
    return F.sha2(F.array_join(sections, ","), 256)


def phrases(text: Column) -> Column:
    """32-bit hashes of runs of up to four words of at most 64 characters, restarted at each sentence."""
    sentences = F.split(text, r"(?<=[.!?])\s|\n", -1)
    runs = F.flatten(F.transform(sentences, lambda s: F.regexp_extract_all(s, F.lit(r"\S{1,64}(?:\s+\S{1,64}){0,3}"), F.lit(0))))
    return F.transform(runs, lambda r: F.xxhash64(r).bitwiseAND(F.lit(0xFFFFFFFF)))


def _hex(number: Column, digits: int) -> Column:
    return F.lpad(F.lower(F.hex(number)), digits, "0")


def with_branches(docs: DataFrame, text_col: str, name: str) -> DataFrame:
    """docs with a column `name`: struct<top, sections, leaves, sketch>, the tree's upper levels and what the fingerprint says of the lowest.

    sections: 12 digits of the node and 4 of its leaves, in order; leaves: their number; sketch: the smallest hashes of six digits, ascending.
    Each step is a column of its own, so that no array is made twice.
    """
    out = docs.withColumn("__lines", F.transform(paragraphs(F.col(text_col)), lambda p: F.struct(F.sha2(p, 256).alias("node"), phrases(p).alias("leaves"))))
    marked = F.transform("__lines", lambda p: F.concat(p["node"], _hex(F.size(p["leaves"]), 8)))
    out = out.select("*", F.array_join(marked, ",").alias("__marked"), F.flatten(F.transform("__lines", lambda p: p["leaves"])).alias("__leaves")).drop("__lines")
    nodes = lambda run: F.array_join(F.transform(F.split(run, ","), lambda x: F.substring(x, 1, 64)), ",")
    below = lambda run: F.aggregate(F.split(run, ","), F.lit(0).cast("long"), lambda n, x: n + F.conv(F.substring(x, 65, 8), 16, 10).cast("long"))
    runs = F.split("__marked", r"(?<=(?:^|,)0[0-9a-f]{71}),", -1)
    out = out.withColumn("__runs", F.transform(runs, lambda r: F.concat(F.sha2(nodes(r), 256), _hex(F.least(below(r), F.lit(65535)), 4))))
    sketch = F.slice(F.sort_array(F.array_distinct(F.transform("__leaves", lambda x: F.shiftrightunsigned(x, 8)))), 1, SKETCH)
    made = F.struct(
        root(F.transform("__runs", lambda r: F.substring(r, 1, 64))).alias("top"), F.transform("__runs", lambda r: F.concat(F.substring(r, 1, 12), F.substring(r, 65, 4))).alias("sections"),
        F.size("__leaves").cast("long").alias("leaves"), sketch.alias("sketch"),
    )
    return out.withColumn(name, made).drop("__marked", "__leaves", "__runs")


def fingerprint(b: Column) -> Column:
    return F.concat_ws(":", b["top"], F.array_join(b["sections"], ""), F.array_join(F.transform(b["sketch"], lambda x: _hex(x, 6)), ""))


def likeness(a: Column, b: Column) -> Column:
    """Of two columns of `with_branches`, from the top down; 0 to 1."""
    leaves = lambda x: F.conv(F.substring(x, 13, 4), 16, 10).cast("long")
    total = lambda xs: F.aggregate(xs, F.lit(0).cast("long"), lambda n, x: n + leaves(x))
    # a section that a text repeats is counted once on both sides, so this stays a lower bound
    certain = 2.0 * total(F.array_intersect(a["sections"], b["sections"])) / (a["leaves"] + b["leaves"])
    # the smallest values of both together are a sample of the union; those that both sketches hold are in both texts
    union = F.slice(F.sort_array(F.array_union(a["sketch"], b["sketch"])), 1, SKETCH)
    whole = (F.size(a["sketch"]) < SKETCH) & (F.size(b["sketch"]) < SKETCH)
    union = F.when(whole, F.array_union(a["sketch"], b["sketch"])).otherwise(union)
    share = F.size(F.array_intersect(F.array_intersect(a["sketch"], b["sketch"]), union)) / F.size(union)
    guess = F.coalesce(F.when(F.size(union) > 0, 2.0 * share / (1 + share)), F.lit(0.0))
    return F.when(a["top"] == b["top"], 1.0).when(a["leaves"] + b["leaves"] == 0, 0.0).otherwise(F.least(F.greatest(certain, guess), F.lit(1.0)))


def trees(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The nodes of every tree: doc_id, level (paragraph, section, root), at (from 0), node, first and last paragraph."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), paragraph_nodes(text).alias("p"))
    runs = F.split(F.array_join("p", ","), r"(?<=(?:^|,)0[0-9a-f]{63}),", -1)
    rows = rows.withColumn("runs", F.transform(runs, lambda r: F.struct(F.sha2(r, 256).alias("node"), F.size(F.split(r, ",")).alias("n"))))
    zero = F.array().cast("array<struct<node: string, n: int, lo: int>>")
    placed = F.aggregate("runs", zero, lambda acc, r: F.concat(acc, F.array(F.struct(r["node"].alias("node"), r["n"].alias("n"), F.when(F.size(acc) > 0, F.element_at(acc, -1)["lo"] + F.element_at(acc, -1)["n"]).otherwise(0).alias("lo")))))
    para = F.transform("p", lambda x, i: F.struct(F.lit("paragraph").alias("level"), i.alias("at"), x.alias("node"), i.alias("lo"), i.alias("hi")))
    sect = F.transform(placed, lambda s, i: F.struct(F.lit("section").alias("level"), i.alias("at"), s["node"].alias("node"), s["lo"].alias("lo"), (s["lo"] + s["n"] - 1).alias("hi")))
    top = F.array(F.struct(F.lit("root").alias("level"), F.lit(0).alias("at"), root(F.transform("runs", lambda s: s["node"])).alias("node"), F.lit(0).alias("lo"), (F.size("p") - 1).alias("hi")))
    return rows.select("doc_id", F.inline(F.concat(top, sect, para)))


def _unpaired(mine: DataFrame, theirs: DataFrame) -> DataFrame:
    """Rows of mine (nodes of one level) that have no partner in theirs, or one at another rank among the partners.

    The n-th occurrence of a node in a document is the partner of the n-th there.
    """
    nth = F.row_number().over(W.partitionBy("doc_id", "node").orderBy("at")).alias("nth")
    m = mine.select("*", nth).alias("m")
    t = theirs.select(F.col("doc_id").alias("d2"), F.col("node").alias("n2"), F.col("at").alias("at2"), nth.alias("nth2")).alias("t")
    met = m.join(t, F.col("doc_id").eqNullSafe(F.col("d2")) & (F.col("node") == F.col("n2")) & (F.col("nth") == F.col("nth2")), "left")
    rank = lambda by: F.row_number().over(W.partitionBy("doc_id", F.col("at2").isNull()).orderBy(by))
    met = met.withColumns({"r1": rank("at"), "r2": rank("at2")})
    return met.where("at2 is null or r1 <> r2").select(*mine.columns)


def differing(a: DataFrame, b: DataFrame) -> DataFrame:
    """Where two versions of the same documents differ: the paragraphs (as `trees` rows of a) that b lacks or has in another order.

    Equal roots are left out, then sections in the same order on both sides, then such paragraphs of the others. Repeats
    count: of one paragraph more on a's side the last is a row. A moved paragraph and those it passed are rows. Unequal
    roots give a row in at least one direction. A null doc_id is an id like others; each id is one document of a version.
    """
    tops = [x.where("level = 'root'").select(F.col("doc_id").alias("d"), F.col("node").alias("n")) for x in (a, b)]
    same = tops[0].join(tops[1].withColumnsRenamed({"d": "d2", "n": "n2"}), F.col("d").eqNullSafe(F.col("d2")) & (F.col("n") == F.col("n2"))).select("d")
    mine, theirs = (x.join(same, F.col("doc_id").eqNullSafe(F.col("d")), "left_anti") for x in (a, b))
    level = lambda x, name: x.where(F.col("level") == name)

    def within(x: DataFrame, other: DataFrame) -> DataFrame:
        runs = _unpaired(level(x, "section"), level(other, "section")).select(F.col("doc_id").alias("d"), F.col("lo").alias("s"), F.col("hi").alias("t"))
        return level(x, "paragraph").join(runs, F.col("doc_id").eqNullSafe(F.col("d")) & F.col("at").between(F.col("s"), F.col("t")), "left_semi")

    return _unpaired(within(mine, theirs), within(theirs, mine)).select("doc_id", "at", "node")


def _cells(docs: DataFrame, id_col: str, text_col: str) -> tuple[str, str, int]:
    """(first row of each cell as JSON, its type, how many cells): blocks of about equally many firsts, in (id, text hash) order.

    At most MOST_CELLS short rows reach the driver.
    """
    narrow = docs.select(F.struct(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("h")).alias("k"))
    cells = max(1, min(MOST_CELLS, narrow.count() // ROWS_PER_CELL))
    ranged = narrow.repartitionByRange(cells, "k").withColumn("at", F.spark_partition_id())
    firsts = ranged.groupBy("at").agg(F.min("k").alias("k")).agg(F.sort_array(F.collect_set("k")).alias("ks")).where(F.size("ks") > 0)
    size = F.greatest(F.ceil(F.sqrt(F.size("ks"))).cast("int"), F.lit(1))
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size("ks") - 1) / size).cast("int")), lambda i: F.slice("ks", i * size + 1, size))
    row = firsts.select(F.to_json(blocks).alias("j"), F.size("ks").alias("n")).first()
    if row is None:
        return "[]", "", 0
    kind = narrow.schema["k"].dataType.simpleString()
    return row["j"], f"array<array<{kind}>>", row["n"]


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", extra: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """doc_id, text, the columns that `extra` adds to them (after the shuffle), and the same of the next row in ascending order (the last: the first) as next_*."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    json, kind, n = _cells(rows, "doc_id", "text")
    own = F.struct(F.col("doc_id").alias("id"), F.xxhash64("text").alias("h"))
    if n:
        size = max(1, math.isqrt(n - 1) + 1)
        blocks = F.from_json(F.lit(json), kind)  # a constant: folded once by the optimizer
        count = lambda xs, k: F.aggregate(xs, F.lit(0), lambda m, x: m + F.when(k(x) <= F.col("__own"), 1).otherwise(0))
        placed = rows.withColumn("__own", own).withColumn("__b", count(blocks, lambda b: b[0]) - 1)
        placed = placed.withColumn("__in", F.get(blocks, F.col("__b"))).withColumn("__cell", F.col("__b") * size + count(F.col("__in"), lambda x: x) - 1)
        first = F.get("__in", F.col("__cell") - F.col("__b") * size) == F.col("__own")
        at = F.when(first, F.array(F.struct(F.col("__cell").alias("at"), F.lit(0).alias("lent")), F.struct(F.pmod(F.col("__cell") - 1, F.lit(n)).alias("at"), F.lit(1).alias("lent"))))
        placed = placed.select("doc_id", "text", F.inline(F.coalesce(at, F.array(F.struct(F.col("__cell").alias("at"), F.lit(0).alias("lent"))))))
    else:
        placed = rows.withColumns({"at": F.lit(0), "lent": F.lit(0)})
    placed = placed.repartition("at")
    placed = extra(placed) if extra else placed
    names = [c for c in placed.columns if c not in ("doc_id", "at", "lent")]
    w = W.partitionBy("at").orderBy("lent", F.col("doc_id").asc_nulls_first(), F.xxhash64("text"), "text")
    return placed.withColumns({f"next_{c}": F.lead(c).over(w) for c in names}).where("lent = 0").drop("at", "lent")


def op7_merkle_fingerprint(spark, sf_dir: str) -> DataFrame:
    """Every document, its edited text and their likeness (contract of operator 7)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    rows = with_next(docs, extra=lambda r: with_branches(r, "text", "own"))
    n = F.length("text")
    cut = F.floor(n / 4).cast("int")
    rows = rows.withColumn("edited", F.concat(F.substring("text", F.lit(1), n - cut), F.substring("next_text", F.lit(1), cut)))
    rows = rows.select("doc_id", n.cast("long").alias("n_chars"), "own", "next_own", "edited")
    rows = with_branches(rows, "edited", "other")
    return rows.select(
        "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), fingerprint(F.col("own")).alias("fingerprint"), fingerprint(F.col("other")).alias("edited_fingerprint"),
        likeness(F.col("own"), F.col("other")).alias("near_edited"), likeness(F.col("own"), F.col("next_own")).alias("near_next"),
    )
