"""A corpus through five stages, each written as Parquet and read again by the next.

All stages but the last return the columns of their input, whatever their names, and take any table that has
doc_id, text, lang and source. An empty table stays empty. Of odd rows:

* quality_rules: a null or empty text has too few words and goes; null lang or source is a group of its own;
  repeated rows are judged alike.
* near_duplicates: of each class the row of the smallest id stays, one of it if it is repeated; a row of null id
  goes if a row with an id has its word set, else one row of each word set stays; a text without words stays.
* decontamination: rows are judged by id and text, so repeated rows and ids that clash are too; a null text is clean.
* secret_scan: a null text stays null; every row stays.
* byte_bpe: a null text has no tokens; one result row for each row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from hullroute.llm import bpe_tree, decontam, minhash_join, quality, secret_ledger
from hullroute.llm.common import materialize, table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rule and their group's limits."""
    return quality.filter_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one of the smallest id."""
    return minhash_join.one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated by the benchmark."""
    return decontam.clean_documents(docs, table(spark, sf_dir, "benchmark"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets in their texts replaced by a mark."""
    return secret_ledger.redact(docs)


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token ids of each document, with the checks of the round trip."""
    from hullroute import _tokenizer_assets

    return bpe_tree.encode_documents(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secret_scan", secret_scan),
    ("byte_bpe", byte_bpe),
]

#: Near duplicates by MinHash and token ids can't be written in SQL; tests/llm compares with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialize(docs, f"stage-{name}")
    return docs
