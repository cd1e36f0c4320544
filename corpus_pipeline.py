"""A corpus pipeline: each stage works on all that the one before kept, as a stored table."""

from __future__ import annotations

from hdvec import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from hdvec.llm import bpe, decontaminate, exact_dedup, langid, simhash
from hdvec.llm.common import materialise
from hdvec.llm.queries import RANKS


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language go."""
    return langid.keep_known(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each set of equal texts stays."""
    return exact_dedup.keep_one(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays."""
    return simhash.keep_one(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain a benchmark passage go."""
    return decontaminate.keep_clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is left."""
    return bpe.encode_decode(docs, _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN, with_ids=False)


STAGES = [
    ("language_id", language),
    ("exact_dedup", exact),
    ("simhash_dedup", near),
    ("decontaminate", benchmark),
    ("byte_bpe", tokens),
]

# No SQL: language identification is learned, fingerprints need XXH64 and tokens the merge ranks.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
