"""The registered queries of the corpus operators and the SQL that answers them where SQL can."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.llm import decontaminate, html, jaccard, licenses, oracles, packing, quality, repeats, secrets, shards, token_counts
from skewjoin.llm.common import read_table, shared_dir, stored


def op1_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.classes(read_table(spark, sf_dir, "documents", "doc_id", "text"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read_table(spark, sf_dir, "documents", "doc_id", "text"))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.digest(read_table(spark, sf_dir, "documents", "doc_id", "text"))


def op4_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.digest(read_table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract(read_table(spark, sf_dir, "pages", "page_id", "url", "html"))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.report(read_table(spark, sf_dir, "documents", "doc_id", "text"), read_table(spark, sf_dir, "benchmark", "item_id", "text"))


def op7_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shards.digest(stored(shards.materialised(read_table(spark, sf_dir, "documents", "doc_id", "text"), key="epoch-0"), "shards"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals and subtotals after inserts, deletes, revisions, a batch sent twice and a compaction, over all documents.

    All documents are inserted under a first tokenizer version; those whose hash is odd are deleted and inserted again; at
    last all are revised to the version that counts.
    """
    docs = read_table(spark, sf_dir, "documents", "doc_id", "text", "source", "lang")
    counted = stored(token_counts.counted(docs, "byte_bpe_50k-1"), "counted")
    first = counted.withColumn("tokenizer_version", F.lit("byte_bpe_50k-0"))
    odd = first.where("pmod(xxhash64(doc_id), 2) = 1")
    ledger = token_counts.Ledger(spark, f"{shared_dir(spark)}/token-counts-{uuid.uuid4().hex}")
    ledger.commit("inserts", token_counts.signed(None, first))
    ledger.commit("deletes", token_counts.signed(odd, None))
    ledger.compact()
    ledger.commit("deletes", token_counts.signed(odd, None))
    ledger.commit("inserts-again", token_counts.signed(None, odd))
    for _ in range(2):
        ledger.commit("revisions", token_counts.signed(first, counted))
    return token_counts.rollup(ledger.totals())


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_rules(read_table(spark, sf_dir, "documents", "doc_id", "text"), read_table(spark, sf_dir, "labels", "doc_id", "quality"))


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(read_table(spark, sf_dir, "documents", "doc_id", "text"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    every = (
        op1_ngram_jaccard,
        op2_packing,
        op3_license_scan,
        op4_repeated_bytes,
        op5_html_text,
        op6_decontamination,
        op7_training_order,
        op8_token_counts,
        op9_quality_rules,
        op10_secret_scan,
    )
    return {f.__name__: f for f in every}


def oracle_sql() -> dict[str, str]:
    return oracles.oracle_sql()
