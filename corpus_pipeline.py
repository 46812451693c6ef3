"""Five text operators in a row over ``documents``: quality rules, near-duplicate removal, repeated-string removal, decontamination, encoding.

Every stage takes (spark, docs, sf_dir); all but the last return the columns of ``documents``.  ``run`` writes each result to the folder
that all executors share and reads it again, as a production run would between stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relgraph.llm import bpe_replay, decontaminate, jaccard_join, quality_ledger, suffix_dedup
from relgraph.llm.shared import shared_folder

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the production policy rejects go."""
    return quality_ledger.keep_passing(docs, quality_ledger.POLICIES[quality_ledger.PRODUCTION])


def ngram_jaccard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near copies one row stays, that of the least id (null is the largest; a hash decides between equal ids).

    Rows are told apart by a number of their own, as ids may be null or repeated; it is written once, so that every reading agrees on it.
    A row without words is a class by itself.
    """
    folder = shared_folder(spark, "rows")
    docs.withColumn("row", F.monotonically_increasing_id()).write.parquet(f"{folder}/numbered")
    numbered = spark.read.parquet(f"{folder}/numbered")
    classes = jaccard_join.similar_documents(numbered, doc_id="row").select(F.col("doc_id").alias("row"), "class_id")
    ranks = numbered.select("row", F.struct(F.col("doc_id").isNull().alias("bare"), "doc_id", F.xxhash64("text").alias("tie"), "row").alias("rank"))
    kept = ranks.join(classes, "row").groupBy("class_id").agg(F.min("rank").alias("rank")).select(F.col("rank.row").alias("row"))
    return numbered.join(kept, "row", "left_semi").drop("row")


def suffix_array(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes of 200-byte strings that stand elsewhere too are cut; a document stays with what is left of it."""
    cut = suffix_dedup.remove_repeated_strings(docs, 200, carry=("lang", "source"))
    return cut.select("doc_id", F.col("kept").alias("text"), "carry.lang", "carry.source", F.char_length("kept").cast("long").alias("n_chars"))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item, as it is or with other values, go."""
    found = decontaminate.leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    gone = found.select(F.col("doc_id").alias("gone")).distinct()
    return docs.join(gone, docs["doc_id"].eqNullSafe(F.col("gone")), "left_anti")


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids (little-endian 32-bit) beside the columns of documents; ``decoded`` is what they spell."""
    from relgraph import _tokenizer_assets as tokenizers

    encoded = bpe_replay.encode(docs, tokenizers.path("byte_bpe_multi_50k.tiktoken"), tokenizers.PATTERN, decoded="decoded")
    return encoded.withColumn("n_tokens", (F.octet_length("ids") / 4).cast("long"))


STAGES = [("quality_rules", quality_rules), ("ngram_jaccard", ngram_jaccard), ("suffix_array", suffix_array), ("decontamination", decontamination), ("byte_bpe", byte_bpe)]

#: Near copies and merges are beyond SQL; tests compare run() with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = shared_folder(spark, "pipeline")
    for name, stage in STAGES:
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{folder}/{name}")
        docs = spark.read.schema(out.schema).parquet(f"{folder}/{name}")
    return docs
