"""A training corpus from raw documents: language filter, near-duplicate removal, repeated-passage removal, source mix, packing.

Every stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame; it is written as Parquet and read again as ``docs`` of the
next. All but the last return the columns of ``documents``. The stages inherit the defined cases of their operators.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from twigspark.llm import bayes_minhash, crf_langid, drr_packing, mixing, word_repeats
from twigspark.llm.common import stash, table

#: A document whose best language has a smaller mean posterior is in none of the known languages.
LEAST_SCORE = 0.4


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in one of the languages learned; those without a letter or without a clear language go."""
    tagger = crf_langid.train(crf_langid.training_sample(docs))
    return crf_langid.known_languages(docs, tagger, LEAST_SCORE)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return bayes_minhash.drop_near_duplicates(docs)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages of more than 50 words that also stand elsewhere."""
    return word_repeats.remove_passages(docs)


def target_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them."""
    return mixing.mixed_documents(docs, table(spark, sf_dir, "labels"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences."""
    return drr_packing.pack(docs).drop("queue")


STAGES = [
    ("language_id", known_language),
    ("near_duplicates", one_of_each_group),
    ("repeated_passages", without_repeats),
    ("source_mix", target_mix),
    ("packing", packed),
]

#: Trained weights decide the first stage and token ids the last: tested against plain Python instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stash(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
