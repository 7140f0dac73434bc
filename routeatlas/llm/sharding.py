"""Sharding by a k-d tree with distributed weighted medians.

Equal texts are one group and stay together. Each group is a point: its language, source, size and text
hash, each scaled to the table's extent; its weight is its bytes. A node that must hold k shards is split along its widest
dimension at the weighted quantile floor(k/2)/k, so the halves hold shards in proportion to their bytes, until
every leaf is one shard. With `target_bytes` the number of shards is the total over the target, rounded up.

The nodes of one level are split together: one pass finds every node's extents, and histogram passes (each
inside the last one's decisive bin, until a bin is a 2^33rd of the extent) find the cuts; the histograms are summed and cut
where they are, and one short row a node reaches the driver. A point's coordinate ends in its hash, so a
frequent language or source is cut inside, too. The tree is held as arrays by node number, and a row finds its node by one
lookup a level from its own columns, so neither plan nor work a row grows with the number of shards but by its logarithm.

Defined results: null text has no bytes and is one group; null languages and sources count as ''; repeated
rows are one group; a group larger than a shard's share makes its shard larger; fewer groups than shards leave
shards empty; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import scratch, written

SHARDS = 40
ROW_BYTES = 16
DIMENSIONS = ("lang", "source", "size", "hash")
SLOT_RANGES = 256


class Tree:
    """Nodes by number, the root 0: shards held, smallest shard, dimension (from 1), cut, first child (0: none; the second follows)."""

    def __init__(self, shards: int):
        self.shards, self.first, self.dimension, self.cut, self.low = [shards], [0], [1], [0.0], [0]

    def split(self, node: int, dimension: int, cut: float) -> None:
        k = self.shards[node] // 2
        self.dimension[node], self.cut[node], self.low[node] = dimension, cut, len(self.low)
        self.shards += [k, self.shards[node] - k]
        self.first += [self.first[node], self.first[node] + k]
        self.dimension += [1, 1]
        self.cut += [0.0, 0.0]
        self.low += [0, 0]

    def open(self) -> list[int]:
        return [n for n, k in enumerate(self.shards) if k > 1 and not self.low[n]]

    def node(self, dimensions: tuple[str, ...]) -> Column:
        """The node that each row falls into."""
        depth = max(self.shards[0] - 1, 0).bit_length()
        where, cut, low = _table(self.dimension, "int"), _table(self.cut, "double"), _table(self.low, "int")
        point = F.array(*dimensions)

        def down(at: Column, _: Column) -> Column:
            child = F.get(low, at)
            return F.when(child == 0, at).otherwise(child + (F.get(point, F.get(where, at) - 1) >= F.get(cut, at)).cast("int"))

        return F.aggregate(F.sequence(F.lit(1), F.lit(depth + 1)), F.lit(0), down)

    def shard(self, dimensions: tuple[str, ...]) -> Column:
        return F.get(_table(self.first, "int"), self.node(dimensions))


def _table(values: list, kind: str) -> Column:
    """A constant array, one literal however long."""
    return F.from_json(F.lit(json.dumps(values)), f"array<{kind}>")


def points(groups: DataFrame) -> DataFrame:
    """(group, bytes, lang, source, size, hash): coordinates in 0..1, the hash as their last digits."""
    ends = groups.agg(F.max("size").alias("size")).first()
    frac = F.pmod(F.col("h1"), F.lit(1 << 40)).cast("double") / float(1 << 40)

    def coded(name: str) -> Column:
        # a stable order of values: the first bytes of their md5 on a grid of 2^20, refined by the group's hash
        code = F.conv(F.substring(F.md5(F.col(name).cast("binary")), 1, 5), 16, 10).cast("double")
        return (code + frac) / float(1 << 20)

    most = max(float(ends["size"] or 1), 1.0)
    return groups.select("h1", "h2", "bytes", coded("lang").alias("lang"), coded("source").alias("source"), ((F.col("size") + frac) / F.lit(most + 1)).alias("size"), frac.alias("hash"))


def grow(cloud: DataFrame, shards: int, dimensions: tuple[str, ...] = DIMENSIONS) -> Tree:
    """The k-d tree over weighted points."""
    top = Tree(shards)
    while todo := top.open():
        number = [-1] * len(top.low)
        for i, n in enumerate(todo):
            number[n] = i
        here = cloud.withColumn("node", F.get(_table(number, "int"), top.node(dimensions))).where("node >= 0")
        spans = here.groupBy("node").agg(F.sum("bytes").alias("bytes"), *[f(d).alias(f"{d}_{k}") for d in dimensions for k, f in (("lo", F.min), ("hi", F.max))]).collect()
        lo, hi, want, wide, cut = ([x] * len(todo) for x in (0.0, 1.0, 0, 1, 0.0))
        for r in spans:
            i = r["node"]
            wide[i] = 1 + max(range(len(dimensions)), key=lambda k: r[f"{dimensions[k]}_hi"] - r[f"{dimensions[k]}_lo"])  # noqa: B023
            lo[i], hi[i] = r[f"{dimensions[wide[i] - 1]}_lo"], r[f"{dimensions[wide[i] - 1]}_hi"]
            want[i] = int(r["bytes"]) * (top.shards[todo[i]] // 2) / top.shards[todo[i]]
        bins = 1 << max(5, min(11, 22 - len(todo).bit_length()))
        for _ in range(-(-33 // (bins.bit_length() - 1))):
            low, width, need = (F.get(_table(x, "double"), F.col("node")) for x in (lo, [max(h - l, 1e-300) for l, h in zip(lo, hi, strict=True)], want))
            value = F.get(F.array(*dimensions), F.get(_table(wide, "int"), F.col("node")) - 1)
            spot = F.least(F.greatest(F.floor((value - low) / width * bins), F.lit(-1)), F.lit(bins))
            sums = here.groupBy("node", spot.alias("bin")).agg(F.sum("bytes").alias("bytes"))
            upto = sums.withColumn("upto", F.sum("bytes").over(W.partitionBy("node").orderBy("bin")))
            decisive = upto.where(F.col("upto") >= need).groupBy("node").agg(F.min(F.struct("bin", "bytes", "upto")).alias("m")).select("node", "m.*").collect()
            for r in decisive:
                i, b, step = r["node"], r["bin"], (hi[r["node"]] - lo[r["node"]]) / bins
                # inside this bin; its nearer edge if the next pass can't narrow it
                nearer = b if want[i] - (r["upto"] - r["bytes"]) <= r["upto"] - want[i] else b + 1
                cut[i] = lo[i] + step * nearer
                if 0 <= b < bins and step > 1e-15:
                    lo[i], hi[i] = lo[i] + step * b, lo[i] + step * (b + 1)
        for i, n in enumerate(todo):
            top.split(n, wide[i], cut[i])
    return top


def shard(docs: DataFrame, shards: int | None = SHARDS, target_bytes: int | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """Per row: doc_id, size (bytes + 16), text_crc32, h1, h2 (text digests), shard, slot (gapless within the shard)."""
    with scratch(docs.sparkSession) as keep:
        text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
        digest = F.md5(text)
        half = lambda at: F.conv(F.substring(digest, at, 15), 16, 10).cast("long")
        rows = docs.select(
            F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + ROW_BYTES).alias("size"), F.crc32(text).alias("text_crc32"), half(1).alias("h1"), half(16).alias("h2"),
            F.coalesce(F.col(lang_col).cast("string"), F.lit("")).alias("lang"), F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("source"),
        )
        rows = written(rows)
        groups = rows.groupBy("h1", "h2").agg(F.sum("size").alias("bytes"), F.min("lang").alias("lang"), F.min("source").alias("source"), F.min("size").alias("size"))
        cloud = written(points(written(groups)))
        if shards is None:
            total = cloud.agg(F.sum("bytes")).first()[0] or 0
            shards = max(1, -(-total // max(target_bytes or 1, 1)))
        tree = grow(cloud, shards)
        leaf = cloud.select("h1", "h2", tree.shard(DIMENSIONS).alias("shard"))
        placed = written(rows.select("doc_id", "size", "text_crc32", "h1", "h2").join(leaf, ["h1", "h2"]))
        # slots: ranges of a hash of the id are counted first, so no shard is sorted in one task
        ranged = placed.withColumn("range", F.pmod(F.xxhash64("doc_id", "h1"), F.lit(SLOT_RANGES)))
        counts = ranged.groupBy("shard", "range").agg(F.count(F.lit(1)).alias("n"))
        before = F.coalesce(F.sum("n").over(W.partitionBy("shard").orderBy("range").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
        starts = counts.select("shard", "range", before.alias("start"))
        inside = F.row_number().over(W.partitionBy("shard", "range").orderBy("doc_id", "h1", "h2")) - 1
        numbered = ranged.withColumn("inside", inside).join(starts, ["shard", "range"])
        return keep(numbered.select("doc_id", "size", "text_crc32", "h1", "h2", F.col("shard").cast("int").alias("shard"), (F.col("start") + F.col("inside")).cast("long").alias("slot")))


def op8_kd_sharding(spark, sf_dir: str) -> DataFrame:
    """All documents in 40 shards of near equal bytes, equal texts together (contract of operator 8)."""
    out = shard(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
