"""A corpus from raw documents to token ids, in five stages; each reads what the one before has written."""

from __future__ import annotations

from privmargins import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from privmargins.llm import bpe, decontam, linededup, simhash, toxicity
from privmargins.llm.common import materialize, read_table


def toxic_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that their nearest labelled examples call toxic go."""
    return toxicity.reject(docs, read_table(spark, sf_dir, "labels"))


def repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that repeat an earlier one within two edits go; documents stay."""
    return linededup.drop_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of near copies (five-word shingles, similarity 0.8), the document with the smallest doc_id stays."""
    return simhash.keep_first(docs, width=5, similarity=0.8)


def benchmark_items(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontam.decontaminate(docs, read_table(spark, sf_dir, "benchmark"))


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as token ids, and decoded again."""
    return bpe.encode_decode(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", toxic_documents),
    ("line_dedup", repeated_lines),
    ("simhash_near_dedup", near_duplicates),
    ("benchmark_decontamination", benchmark_items),
    ("bpe_encoding", token_ids),
]

#: SQL cannot express byte-pair merging or fingerprint groups; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each written to the shared folder and read again."""
    docs = read_table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs, name)
    return docs
