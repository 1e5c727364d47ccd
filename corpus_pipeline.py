"""Training-corpus pipeline over `documents`: language, quality, near-duplicates, repeated passages, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.llm import langid, minhash, packing, quality, suffix_dedup
from shroudset.llm.bpe import default_vocabulary
from shroudset.llm.textops import documents, materialise, ship


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language learned from those with a language; `und` goes."""
    ship(spark)
    return langid.keep_identified(docs)


def keep_good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule and the classifier, fitted on the labelled ones, keep."""
    ship(spark)
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def keep_one_of_each_class(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates: that of the least id."""
    ship(spark)
    return minhash.keep_one(docs)


def remove_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without any passage of 50 words that also occurs elsewhere; every document stays, n_chars follows its text."""
    ship(spark)
    kept = suffix_dedup.strip_repeats(docs)
    return kept.withColumn("n_chars", F.coalesce(F.length("text").cast(kept.schema["n_chars"].dataType), "n_chars"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences that fill 4096 tokens."""
    ship(spark)
    return packing.pack(docs, default_vocabulary())


STAGES = [
    ("language_id", keep_known_languages),
    ("quality_rules", keep_good_quality),
    ("near_duplicates", keep_one_of_each_class),
    ("repeated_passages", remove_repeated_passages),
    ("packing", pack_sequences),
]

#: No stage can be said in SQL: models, hashed signatures and tokenisation. Tested by brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written as Parquet and read again."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
