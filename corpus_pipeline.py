"""From raw documents to packed training sequences, each stage written before the next one reads it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from seqmend.llm import minhash, mixing, packing, toxicity
from seqmend.llm.common import documents, settle


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the lexicon scores below the threshold. Labels teach the lexicon; no score sees one."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return toxicity.keep_clean(docs, toxicity.fit(docs, labels))


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked at 0.8 or more of their five-word shingles, directly or through others, the smallest doc_id."""
    return minhash.keep_one(docs, percent=80)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole documents by weighted fair queueing, a repeated document once for each time it is served."""
    return mixing.served(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents with their places in sequences of at most 1,024 tokens."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("minhash_near_dedup", one_of_each_group),
    ("mix_sources", mix_sources),
    ("best_fit_packing", pack_sequences),
]

#: Tokens, lexicons and hashes of a shuffle are beyond SQL: tests/llm hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir).select(*docs.columns), name)
    return STAGES[-1][1](spark, docs, sf_dir)


