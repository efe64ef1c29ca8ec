"""A training-corpus pipeline over ``documents``: five stages, each written as Parquet and read again by the next.

The stages read the columns doc_id, text, lang, source and n_chars. Nulls, empty and very long texts, ties,
repeated rows and empty tables have the results that the stages' operators define.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from overlapcount.llm import decontaminate, line_dedup, mixing, simhash, toxicity
from overlapcount.sources.folders import fresh_folder
from overlapcount.llm.folds import fold
from overlapcount.llm.queries import EPOCHS, LANGUAGES, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weakly supervised classifier does not reject."""
    linear, _ = toxicity.fit(docs, table(spark, sf_dir, "labels"), fold("doc_id", 5) != 0)
    return toxicity.drop_toxic(docs, linear)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents without lines that many of them repeat."""
    return line_dedup.dedup_lines(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates: five-word shingles, at least 0.8 alike."""
    return simhash.dedup(docs)


def drop_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no passage of the benchmark."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents taken at the target weights, with ``copies`` and ``n_tokens``."""
    return mixing.mix(docs, LANGUAGES, max_epochs=EPOCHS)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_lines),
    ("near_dedup", drop_near_copies),
    ("decontaminate", drop_benchmarks),
    ("mix", mix_sources),
]
#: Scores, hashes and seeded orders are out of SQL's reach.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    folder = fresh_folder(spark, "pipeline")
    for i, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{i}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
