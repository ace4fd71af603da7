"""A training corpus from raw documents, in five stages.

Each stage takes (spark, docs, sf_dir), works on all rows that its predecessor
kept and returns a DataFrame; ``run`` writes it and reads it again as the next
stage's documents.  All stages but the last keep the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankfuse.llm import bpe, decontam, jaccard, linededup, toxicity
from rankfuse.llm.frames import table, written


def toxic_documents_go(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without toxic sentences; nulls and empty texts stay, other columns are untouched."""
    return toxicity.reject(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def repeated_lines_go(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that (nearly) repeat an earlier one, or equal it if they are short; documents that lose lines and keep no non-empty one go. Nulls and empty texts stay."""
    return linededup.remove(docs, linededup.duplicates(docs))


def near_copies_go(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id of each group of near copies; nulls and texts without words stay."""
    return jaccard.thin(docs)


def benchmark_leaks_go(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark items; nulls and empty texts stay."""
    return decontam.reject(docs, table(spark, sf_dir, "benchmark"))


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, token_ids, round_trip) of what is left; a null text has nulls."""
    return bpe.encode(docs)


STAGES = [
    ("toxicity", toxic_documents_go),
    ("line_dedup", repeated_lines_go),
    ("ngram_jaccard", near_copies_go),
    ("decontamination", benchmark_leaks_go),
    ("bpe", token_ids),
]

#: Training, clustering and encoding are beyond SQL; the tests hold ``run`` against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
