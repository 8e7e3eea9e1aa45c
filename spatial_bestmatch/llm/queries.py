"""The queries of this subpackage: each derives the asked-for columns from its operator over a whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import audio, bpe, packing, pii, quality_classifier, quality_rules, secret_scan, simhash, substring_dedup, toxicity
from .common import load_documents


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.repeats(load_documents(spark, sf_dir))


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(load_documents(spark, sf_dir))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(load_documents(spark, sf_dir))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.components(load_documents(spark, sf_dir))
    return found.select("doc_id", simhash.hexadecimal(F.col("fp")).alias("fingerprint"), "component_id")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from spatial_bestmatch import _tokenizer_assets

    return packing.pack(load_documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from spatial_bestmatch import _tokenizer_assets

    return bpe.round_trip_digests(load_documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A source is an owner; equal texts are one repository, wherever they stand."""
    return secret_scan.find(load_documents(spark, sf_dir), repo=F.md5(F.coalesce("text", F.lit(""))), owner=F.col("source"))


def op8_audio_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables hold no sound, so each text's bytes are read as 8-bit PCM: copies and near copies are the recordings to align."""
    return audio.align(load_documents(spark, sf_dir), F.col("text"))


def judged(scored: DataFrame, held_out: Column) -> DataFrame:
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op9_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, fold = load_documents(spark, sf_dir), toxicity.fold(F.col("doc_id"), 3)
    model = quality_classifier.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), fold != 1)
    return judged(quality_classifier.score(docs, model), fold == 1)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, fold = load_documents(spark, sf_dir), toxicity.fold(F.col("doc_id"), 5)
    judge = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), fold != 0)
    return judged(toxicity.score(docs, judge), fold == 0)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_substring_dedup": op1_substring_dedup,
    "op2_pii": op2_pii,
    "op3_quality_rules": op3_quality_rules,
    "op4_simhash": op4_simhash,
    "op5_packing": op5_packing,
    "op6_byte_bpe": op6_byte_bpe,
    "op7_secret_scan": op7_secret_scan,
    "op8_audio_fingerprints": op8_audio_fingerprints,
    "op9_quality_classifier": op9_quality_classifier,
    "op10_toxicity": op10_toxicity,
    "pipeline": pipeline,
}

ORACLE_SQL: dict[str, str] = {}
