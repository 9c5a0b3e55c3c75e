"""A training-data pipeline of five stages over `documents`.

Each stage takes (spark, docs, sf_dir) and gives a DataFrame that is written as Parquet and read again as the
next one's docs. All but the last keep the columns of documents. Null, empty and repeated rows are handled as the
operators' docstrings say; an empty table passes through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from postpress.llm import bpe, mixing, ordermin, pii, quality
from postpress.llm.common import materialise, table, vocabulary


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    keep = quality.judge(docs.withColumnsRenamed({c: f"_{c}" for c in docs.columns}), "_text").where("kept")
    return keep.selectExpr(*(f"`_{c}` AS `{c}`" for c in docs.columns))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates stays."""
    return ordermin.keep_one(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data and secrets are replaced by their kind; n_chars follows the text."""
    return pii.redact(docs, length_col="n_chars")


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them; sources weigh 1, 2, 3 in turn, by code point."""
    return mixing.repeated(docs)


def bpe_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded texts."""
    return bpe.encode_digests(docs, vocabulary("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("personal_data", personal_data),
    ("source_mix", source_mix),
    ("bpe_tokens", bpe_tokens),
]

#: Sketches, the trained field and the merges have no SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
