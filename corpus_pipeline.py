"""A corpus pipeline over documents: each stage calls one operator and works on all that the stage before kept.

Stages take (spark, docs, sf_dir) and return a table; run() writes every stage's table as Parquet to the shared folder
and gives what it reads back to the next one. All stages but the last return the columns of documents. Null texts,
texts without a letter, copies and contaminated documents leave at the stage that judges them; an empty table passes
through every stage as an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxpath.llm.common import load, materialise, scratch
from boxpath.llm.decontamination import contamination
from boxpath.llm.language_id import with_language
from boxpath.llm.ngram_join import ngram_join
from boxpath.llm.packing import pack_documents
from boxpath.llm.substring_dedup import remove_repeats

#: The stages' near-duplicate rule: five words, similarity 0.8 or more.
SHINGLE_WORDS, PERCENT = 5, 80


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which the network reads some language; null texts and texts without a letter (und) go. lang stays as given.

    Each row is judged by its own text, whatever its doc_id; where no language could be learned, rows with letters stay.
    """
    return with_language(docs, "_lang_pred").where("_lang_pred is null or _lang_pred <> 'und'").drop("_lang_pred")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group that links connect; rows with the same doc_id stay together."""
    with scratch(spark) as keep:
        groups = ngram_join(docs, SHINGLE_WORDS, PERCENT)
        # written first: Spark then knows its size, and need not shuffle the texts where it is small
        gone = keep(groups.where("component_id < doc_id").select("doc_id").distinct(), "gone")
    return docs.join(gone, "doc_id", "left_anti")


def remove_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the passages of 13 words or more that a document with a smaller doc_id holds."""
    return remove_repeats(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no benchmark item is found in."""
    hit = materialise(contamination(docs, load(spark, sf_dir, "benchmark")).select("doc_id").distinct(), "hit")
    return docs.join(hit, "doc_id", "left_anti")


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all pieces of all documents in sequences."""
    return pack_documents(docs)


STAGES = [
    ("language_id", identify_language),
    ("ngram_jaccard_join", drop_near_duplicates),
    ("substring_dedup", remove_repeated_passages),
    ("benchmark_decontamination", drop_contaminated),
    ("best_fit_packing", pack),
]

#: The stages use a network and a tokenizer, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs
