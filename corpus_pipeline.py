"""The pipeline over documents: quality rules, near-duplicates, private data, mixing, packing.

Every stage takes (spark, docs, sf_dir) and gets all that its predecessor kept; all but the last return the columns of documents. Documents
without id or text: the quality rules reject a text without a word; the other cases are defined in each operator's module.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import shared_folder
from retract.llm import mixing, packing, quality, sanitise, superminhash


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose calibrated quality reaches the threshold."""
    return quality.kept(docs, quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that with the least id, of each group of near-duplicates. Of rows that share an id the one by which groups() judges it stays (the least hash of
    the lower-cased text), of equal rows one. Rows without an id can't be named in a group and stay."""
    dropped = superminhash.groups(docs).where("doc_id != group_id").select(F.col("doc_id").alias("_dropped"))
    known = docs.where("doc_id IS NOT NULL")
    left = known.join(dropped, known["doc_id"] == dropped["_dropped"], "left_anti")
    order = [F.xxhash64(F.lower(F.coalesce("text", F.lit("")))), *[c for c in docs.columns if c != "doc_id"]]
    first = left.withColumn("_row", F.row_number().over(W.partitionBy("doc_id").orderBy(*order))).where("_row = 1").drop("_row")
    return first.unionByName(docs.where("doc_id IS NULL"))


def private_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without protected entities and the terms that disclose them."""
    return sanitise.sanitised(docs, chars_col="n_chars")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document once or more, so that sources have their target weights and none loses a document."""
    return mixing.mixed(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Training sequences: which piece of which document stands where."""
    return packing.packed(docs)


STAGES = [("quality_rules", quality_rules), ("near_dedup", near_dedup), ("private_data", private_data), ("mix_sources", mix_sources), ("pack", pack)]
ORACLE_SQL = None  # a trained classifier and random rounding aren't SQL; tests/llm compares the run with a plain version


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_folder(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs.write.parquet(f"{folder}/{k}-{name}")
            docs = spark.read.parquet(f"{folder}/{k}-{name}")
    return docs
