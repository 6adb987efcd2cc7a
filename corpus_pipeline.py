"""A corpus pipeline of five stages, each one operator of trajsyn.llm on all rows that the stage before kept.

Rows of `documents` (doc_id, text, lang, source, n_chars, and any other columns) go in.  Null and empty
texts pass the filters and end with the end id alone.  A stage's result is written as Parquet in the shared
folder and read again, so a lost executor costs a stage at most.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from trajsyn.llm.common import staged, table, unstage
from trajsyn.llm.decontaminate import decontaminate
from trajsyn.llm.neardup import drop_near_duplicates
from trajsyn.llm.pii import redact
from trajsyn.llm.sp_codec import encode_documents
from trajsyn.llm.toxicity import drop_toxic

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model rejects go; it is fitted on labelled rows of docs."""
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group (0.8 or more on five-word shingles) stays."""
    return drop_near_duplicates(docs, percent=80, words=5)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of benchmark items are cut out; a document that is mostly such passages goes."""
    return decontaminate(docs, table(spark, sf_dir, "benchmark"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in texts is replaced by the name of its kind."""
    return redact(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and the ids of every document left."""
    return encode_documents(docs, with_ids=True)


STAGES: list[tuple[str, Stage]] = [
    ("toxicity", toxicity),
    ("near_dedup", near_dedup),
    ("benchmark_decontamination", benchmark_decontamination),
    ("personal_data", personal_data),
    ("encode", encode),
]

#: No stage but the second and third can be put in SQL; tests compare run() with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    last = None
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = staged(docs, f"pipeline-{name}")
            if last is not None:
                unstage(last)
            last = docs
    return docs
