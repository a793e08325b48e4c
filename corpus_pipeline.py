"""A corpus pipeline out of five of the training-data operators.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as
Parquet and read again for the next one. All but the last return the columns of
documents; the last adds token_ids.
"""

from __future__ import annotations

from roadmatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm import decontaminate, exact_dedup, language_id, pair_bpe, simhash_dedup
from roadmatch.llm.common import documents, stored

#: SQL can't express the language filters, SimHash linking or BPE; the tests hold run() against a brute-force version.
ORACLE_SQL = None


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents whose language the filters can tell."""
    return language_id.accepted(docs, F.lit(True))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each text."""
    return exact_dedup.without_copies(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group that is alike by 0.8 or more; shingles of five words."""
    return simhash_dedup.one_of_each(docs, shingle=5, similarity=0.8)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents without benchmark passages."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds the ids of each text."""
    return pair_bpe.encode_ids(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("language_id", language), ("exact_dedup", exact), ("simhash_near_dedup", near), ("decontaminate", uncontaminated), ("bpe", encode)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
