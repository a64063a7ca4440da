"""A training-data pipeline of five stages; each takes (spark, docs, sf_dir) and returns the next one's docs."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linsketch.llm import decontamination, ngram_jaccard, pii, sentencepiece_codec, toxicity
from linsketch.llm.common import crc_mod, heaps_given_back, shared_folder, table
from linsketch.llm.token_counts import vocabulary_path


# Defined results of all stages: null and empty texts are clean, different from everything and code to no ids; rows that repeat
# an id stay or go together only where a stage judges ids; empty tables give empty tables; further columns are kept up to the
# last stage, whatever their names.


def toxic_documents_go(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the model of the labelled ones doesn't reject."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"), crc_mod(F.col("doc_id"), 5) != 0)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest document of each group of near duplicates (five words, 0.8)."""
    return ngram_jaccard.keep_one_per_group(docs)


def test_items_go(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that hold no item of the benchmark."""
    return decontamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def personal_data_renamed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by pseudonyms under the session's key."""
    return pii.pseudonymise(docs, pii.key_of(spark))


def coded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The ids of every document, with their digest and whether they decode to the same text."""
    return sentencepiece_codec.digest(docs, vocabulary_path("piece_bpe_32k.model"), 4 << 20, forget=True, with_ids=True)


def with_room(stage: Callable[[SparkSession, DataFrame, str], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """A stage that begins once the executors have given back the heap that the one before took."""

    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        heaps_given_back(spark)
        return stage(spark, docs, sf_dir)

    return run


STAGES = [
    ("toxicity", with_room(toxic_documents_go)),
    ("ngram_jaccard_join", with_room(one_of_each_group)),
    ("decontamination", with_room(test_items_go)),
    ("pii", with_room(personal_data_renamed)),
    ("sentencepiece", with_room(coded)),
]

#: A learned model, edit distances, keyed digests and a piece vocabulary have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over `documents`; each result is written as Parquet to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        path = f"{folder}/{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
