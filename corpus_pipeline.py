"""A training corpus made from the documents table, in five stages.

Each stage works on all that its predecessor kept, is written as Parquet in the shared folder, and read again by the next one. All
stages but the last return the columns of documents; the last one returns (doc_id, ids, n_tokens, intact). Rows with a null doc_id pass
all filters but toxicity, which judges their text like any other; null texts are kept. See the operators' modules for other edge cases.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from xmlview.llm import decontaminate, line_dedup, ngram_join, sentencepiece_scan, toxicity
from xmlview.llm.frames import shared_folder, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7, trained on the labels; the documents it finds toxic go."""
    return toxicity.reject(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 8: of each component of alike lines one stays; a document with no line left goes."""
    return line_dedup.remove(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 10: of each group of alike documents the one with the least doc_id stays."""
    return ngram_join.keep_one(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: documents that hold a benchmark item, also with other values, go."""
    return decontaminate.remove(docs, table(spark, sf_dir, "benchmark"))


def to_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 1: the ids of what is left."""
    return sentencepiece_scan.encode(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", drop_near_copies),
    ("benchmark decontamination", drop_contaminated),
    ("SentencePiece", to_pieces),
]

#: The trained classifier and MinHash can't be expressed in SQL; tests hold the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    where = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{where}/{i}")
        docs = spark.read.parquet(f"{where}/{i}")
    return docs
