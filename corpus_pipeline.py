"""From raw documents to sharded training data: five stages, each one operator.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of
documents. Between stages the rows are written as Parquet in the shared folder and read again, so
a lost executor repeats one stage at most.

Defined results: null texts have the empty text's score and no shingles, words or bytes; a stage on an
empty table returns an empty table; columns beyond those of documents are carried along.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written
from routeatlas.llm import decontaminate, mixing, neardup, quality, sharding


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier, taught by all labels, does not reject."""
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return docs.withColumn("__good", quality.score(model, F.col("text"))).where(F.col("__good") >= 0.5).drop("__good")


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of near-duplicates (five-word shingles, 0.8) the document with the smallest id; of rows equal in id and text one.

    Rows are told apart by id and a hash of the text, so an id of several texts names none of them. Rows without an id are
    in no group. Texts are shuffled once, to meet the keys that stay.
    """
    text = F.xxhash64("text")
    marked = docs.withColumn("__row", F.when(F.col("doc_id").isNotNull(), F.struct(F.col("doc_id").alias("id"), text.alias("h"))))
    kept = neardup.near_duplicates(marked, k=5, similarity=0.8, id_col="__row").where("kept and doc_id is not null").select(F.col("doc_id").alias("__row"))
    keys = written(kept.distinct())
    left = marked.join(keys.hint("merge"), "__row", "left_semi")
    if keys.count() < kept.count():
        left = left.dropDuplicates(["__row"])
    unnamed = docs.where("doc_id is null").withColumn("__text", F.sha2("text", 256)).dropDuplicates(["__text"])
    return left.select(*docs.columns).unionByName(unnamed.select(*docs.columns))


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which less than a twentieth of the words lie in benchmark windows."""
    judged = decontaminate.contamination(docs.withColumnRenamed("hit", "__own_hit"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return judged.where(~decontaminate.is_contaminated(F.col("hit"))).drop("hit").withColumnRenamed("__own_hit", "hit")


def to_target_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix of domains, languages and sources; a row occurs once for each of its copies."""
    return mixing.mix(docs)


def into_shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, size, text_crc32, shard and slot of every row, equal texts together."""
    return sharding.shard(docs).select("doc_id", "size", "text_crc32", "shard", "slot")


STAGES = [
    ("quality classifier", keep_good),
    ("minhash near-dedup", one_of_each_group),
    ("benchmark decontamination", without_benchmark),
    ("mixing to target weights", to_target_weights),
    ("sharding", into_shards),
]

#: Compression sizes and minima of hashes have no SQL form; the tests compare the stages with plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = written(docs)
    return docs
