"""The registered queries of this subpackage; each applies its operator to the whole table it is meant for."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigspark.llm import bayes_minhash, crf_langid, drr_packing, hilbert_shards, html_blocks, kmeans_tree, mixing, runlength_dedup, simhash, warc
from twigspark.llm.common import table


def op1_runlength_dedup(spark: SparkSession, folder: str) -> DataFrame:
    return runlength_dedup.removal_report(table(spark, folder, "documents", "doc_id", "text"))


def op2_hilbert_shards(spark: SparkSession, folder: str) -> DataFrame:
    return hilbert_shards.shard_query(table(spark, folder, "documents"))


def op3_warc_transactions(spark: SparkSession, folder: str) -> DataFrame:
    return warc.captures_query(table(spark, folder, "pages", "page_id", "url", "html"))


def op4_simhash(spark: SparkSession, folder: str) -> DataFrame:
    return simhash.edited_pairs(table(spark, folder, "documents", "doc_id", "text"))


def simhash_block_tables(spark: SparkSession, folder: str) -> DataFrame:
    """The other half of op4's method: which fingerprints lie within three bits of which."""
    found = simhash.near_texts(table(spark, folder, "documents", "doc_id", "text"))
    return found.select("fingerprint", "members", "least_id", F.concat_ws(" ", "near").alias("near"))


def op5_kmeans_tree(spark: SparkSession, folder: str) -> DataFrame:
    return kmeans_tree.neighbours(table(spark, folder, "embeddings", "vec_id", "embedding"))


def op6_html_blocks(spark: SparkSession, folder: str) -> DataFrame:
    return html_blocks.extract(table(spark, folder, "pages", "page_id", "url", "html"))


def op7_quality_mix(spark: SparkSession, folder: str) -> DataFrame:
    mixed = mixing.mix_labelled(table(spark, folder, "documents"), table(spark, folder, "labels"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op8_bayes_minhash(spark: SparkSession, folder: str) -> DataFrame:
    found = bayes_minhash.near_duplicates(table(spark, folder, "documents", "doc_id", "text"))
    return found.select("doc_id", "n_shingles", "component_id", "kept")


def op9_mixture_packing(spark: SparkSession, folder: str) -> DataFrame:
    packed = drr_packing.pack(table(spark, folder, "documents", "doc_id", "source", "text"))
    return packed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def op10_crf_langid(spark: SparkSession, folder: str) -> DataFrame:
    return crf_langid.identify(table(spark, folder, "documents", "doc_id", "text", "lang"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_runlength_dedup, op2_hilbert_shards, op3_warc_transactions, op4_simhash, simhash_block_tables, op5_kmeans_tree, op6_html_blocks, op7_quality_mix, op8_bayes_minhash, op9_mixture_packing, op10_crf_langid)}


def oracle_sql() -> dict[str, str]:
    return {"op3_warc_transactions": warc.ORACLE, "op7_quality_mix": mixing.ORACLE, "op8_bayes_minhash": bayes_minhash.ORACLE}
