"""A training-corpus pipeline over ``documents``: classify, dedup lines, dedup texts, mix, encode.

Each stage reads the table that the stage before wrote and works on all of it.  All but the last return
the columns of ``documents``; the last returns ids of tokens as digests, a row for each text of the mix.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from simspark.llm import bpe, linededup, mixing, quality, simhash
from simspark.llm._io import drop_table, passing_tables, shared_table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts that the quality classifier rejects go."""
    return quality.good(docs.select(*COLUMNS), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that ten texts or more share go; n_chars is set anew."""
    from pyspark.sql import functions as F

    out = linededup.dedup_lines(docs.select(*COLUMNS))
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def dedup_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near-duplicates the text with the least id stays."""
    return simhash.one_of_each(docs.select(*COLUMNS))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources are brought to their target weights: a row for each pass that takes words of a text."""
    return mixing.mixed_documents(docs.select(*COLUMNS))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded text."""
    return bpe.as_query(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", classify),
    ("line dedup", dedup_lines),
    ("simhash near-dedup", dedup_texts),
    ("mixing", mix),
    ("bpe", encode),
]

#: A trained classifier and merge rounds are beyond SQL; tests compare the stages with plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what a stage wrote on its way, and what it read, is deleted when its result is written."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        with passing_tables() as made:
            out = shared_table(stage(spark, docs, sf_dir), name.replace(" ", "-"))
            made[:] = [t for t in made if t is not out]
        drop_table(docs)  # the given table is not one that was written here, and stays
        docs = out
    return STAGES[-1][1](spark, docs, sf_dir)
