"""Queries of the training-data operators and, where SQL can say the same, their SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from retract.functions.lineage import shared_folder
from retract.llm import chat, mixing, packing, piecewise, quality, recompression, repeats, sanitise, suffix_array, superminhash, warc


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.scored(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def chat_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations written as raw transcripts in six styles, and their turns recovered."""
    conversations = table(spark, sf_dir, "conversations")
    return chat.parsed(chat.transcripts(conversations), chat.train(conversations))


def warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages written as WARC files in the shared folder, and their responses read back."""
    path = f"{shared_folder(spark).rstrip('/')}/warc-{uuid.uuid4().hex}"
    warc.archive(table(spark, sf_dir, "pages"), path)
    return warc.pages(spark, path)


QUERIES = {
    "op1_substring_dedup": lambda s, d: recompression.repeated_spans(table(s, d, "documents")),
    "op2_warc": warc_round_trip,
    "op3_chat_formatting": chat_turns,
    "op4_document_fingerprints": lambda s, d: piecewise.fingerprinted(table(s, d, "documents")),
    "op5_mixing_sources": lambda s, d: mixing.copies(table(s, d, "documents")),
    "op6_quality_rules": quality_rules,
    "op8_pii": lambda s, d: sanitise.report(table(s, d, "documents")),
    "op7_minhash_near_dedup": lambda s, d: superminhash.groups(table(s, d, "documents")),
    "op9_best_fit_packing": lambda s, d: packing.packed(table(s, d, "documents")),
    "op10_suffix_array_dedup": lambda s, d: suffix_array.repeated_spans(table(s, d, "documents")),
}

ORACLES = {
    "op3_chat_formatting": chat.SQL,
    "op2_warc": "SELECT page_id, url, html FROM pages",
    "op1_substring_dedup": repeats.span_sql("documents", 50),
    "op10_suffix_array_dedup": repeats.span_sql("documents", 50),
}
