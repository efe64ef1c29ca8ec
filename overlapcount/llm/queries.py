"""The ten operator queries and the pipeline, over the tables of one folder."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, edit_prints, language_id, line_dedup, mixing, pii, quality, secret_scan, simhash, toxicity
from .folds import fold
from .oracles import ORACLES


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    texts = language_id.labelled_texts(docs, fold("doc_id", 5) != 0)
    found = language_id.identify(docs.select("doc_id", "text"), texts)
    return found.select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "lang_pred", "score")


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = quality.fit(docs, table(spark, sf_dir, "labels"), fold("doc_id", 3) != 1)
    return quality.score(docs, model).select("doc_id", (fold("doc_id", 3) == 1).alias("held_out"), "score", "predicted")


def op4_edit_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_prints.edit_report(table(spark, sf_dir, "documents"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.drop_lines(docs, texts=False).select("doc_id", "n_lines", "n_dropped", "kept_sha256")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    linear, _ = toxicity.fit(docs, table(spark, sf_dir, "labels"), fold("doc_id", 5) != 0)
    return toxicity.score(docs, linear).select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "score", "predicted")


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.secrets_report(table(spark, sf_dir, "documents"))


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pii_report(table(spark, sf_dir, "documents"))


#: Target weights of the mix by language; sources within one weigh what they hold.
LANGUAGES = {("text", "en"): 0.5, ("text", "de"): 0.2, ("text", "fr"): 0.2, ("text", "es"): 0.1}
#: A language may be taken so many times to reach its weight.
EPOCHS = 2.0


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"), LANGUAGES, max_epochs=EPOCHS).select("doc_id", "lang", "source", "copies", "n_tokens")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    of = (op1_language_id, op2_simhash, op3_quality, op4_edit_fingerprints, op5_line_dedup, op6_toxicity, op7_decontaminate, op8_secret_scan, op9_pii, op10_mixing, pipeline)
    return {f.__name__: f for f in of}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
