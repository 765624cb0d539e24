"""From raw documents to token ids: quality rules, exact dedup, near dedup, mixing, encoding.

Every stage works on all rows that its predecessor kept and, but for the last,
returns the columns of ``documents``. ``run`` writes each stage's rows as Parquet
in the folder that the session shares and reads them again, so a lost executor
costs at most the stage that runs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from depkeeper.llm import byte_bpe, exact_dedup, mixing, quality_rules, simhash
from depkeeper.llm.common import materialise, table
from depkeeper.llm.registry import multi_vocabulary


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the repetition rules reject go."""
    return quality_rules.keep_good(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the one with the smallest doc_id stays."""
    return exact_dedup.drop_exact_copies(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of similar texts (five-word shingles, similarity 0.8) the one with the smallest doc_id stays."""
    return simhash.drop_near_copies(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target weight says, three times at most."""
    return mixing.mix(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, n_tokens and ids of every row."""
    return byte_bpe.encode(docs, multi_vocabulary(), keep=("lang", "source"))


STAGES = [
    ("quality rules", quality),
    ("exact dedup", exact),
    ("simhash near-dedup", near),
    ("mixing", mixed),
    ("byte-level bpe", encoded),
]

#: SQL has neither the fingerprints nor the merges; tests hold every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name.replace(' ', '-')}")
    return docs
