"""A corpus pipeline: toxic documents go, repeated lines go, one of each group of near copies stays, documents with benchmark passages go, and the rest is packed."""

from __future__ import annotations

from edgemine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgemine.llm import decontaminate, fuzzy_lines, minhash, packing, toxicity
from edgemine.llm.common import Scratch


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the lexicon, learned from all labelled documents that are not held out, does not call toxic."""
    learned_from = spark.read.parquet(f"{sf_dir}/documents.parquet")
    lexicon = toxicity.learn_from_tables(learned_from, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    plan = toxicity.LexiconPlan()
    return docs.where(toxicity.score_column(docs["text"], lexicon) < plan.threshold)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without repeated lines; one that loses lines and keeps none of its own, but blank ones and short repeats, goes. n_chars is counted anew where lines went."""
    return fuzzy_lines.replace_text(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: sets of five-word shingles at least 0.8 alike."""
    return minhash.keep_one_of_each(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of the benchmark."""
    return decontaminate.without_benchmark(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The remaining documents in sequences of 2048 tokens."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_copies),
    ("decontamination", drop_benchmark),
    ("packing", pack_sequences),
]

#: No SQL: hashes of words, a learned lexicon and best-fit packing lie outside it. tests/llm holds run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder and read again."""
    scratch = Scratch(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = scratch.save(stage(spark, docs, sf_dir))
    return docs
