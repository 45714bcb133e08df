"""A training-data pipeline of five stages, each calling one operator of sparkcover.llm.

language ID -> exact dedup -> near dedup by word shingles -> mixing to target weights -> BPE encoding.
Every stage gets all rows that its predecessor kept; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.llm import bpe, exact_dedup, jaccard_join, language, mixing
from sparkcover.llm.queries import vocabulary_path
from sparkcover.runtime import materialize, ship, table

#: A document goes if no language is found in it, or if the winner's score is below this.
LEAST_SCORE = 0.1


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that are in none of the learned languages; keeps the others as they are.

    Texts that are null, empty or without a letter go. Repeated rows fare alike. Columns of any name stay; without labelled rows, or without rows, all go.
    """
    ship(spark)
    columns = docs.columns
    model = language.fit(docs)
    said = language.predict(docs, model, keep=columns, out=("__lang_pred", "__score"))
    return said.where((F.col("__lang_pred") != language.UNKNOWN) & (F.col("__score") >= LEAST_SCORE)).select(*columns)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of equal texts.

    Null texts count as empty and are one group; ties go to the smallest id, a null id being the largest; of repeated rows one stays.
    """
    return exact_dedup.drop_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each component of near duplicates.

    Texts without words and rows without an id stay; rows that repeat the id of a kept document stay with it; whole texts of any length are compared.
    """
    ship(spark)
    return jaccard_join.drop_near_copies(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Puts the documents in their mixed order: files and rows follow the schedule. No document is lost.

    A null source is a source of its own; every row has its own place, with a null or repeated id too; an empty table stays empty.
    """
    return mixing.in_mixed_order(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded text, with each document's slot and place in the mix: files keep no order.

    A null text is empty and has no tokens; a row per row, repeated ones too, each with its own place; of other columns only ``source`` is read.
    """
    ship(spark)
    keyed = mixing.named(docs).withColumn("__key", F.struct("__name", "doc_id"))
    coded = bpe.encode(keyed, vocabulary_path(), key="__key", with_ids=False)
    digests = [c for c in coded.columns if c != "doc_id"]
    rows = coded.select(F.col("doc_id.__name").alias("__name"), F.col("doc_id.doc_id").alias("doc_id"), *digests)
    placed = mixing.with_places(rows, mixing.places(docs))
    return placed.select("doc_id", *digests, F.col("__slot").alias("slot"), F.col("__place").alias("place"))


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("bpe", encode_tokens),
]

#: Kernel language ID and BPE can't be written in SQL; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
