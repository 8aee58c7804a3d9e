"""The operators of this subpackage as queries over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bagminhash, binrecords, decontam, langid, linededup, mixing, permindex, substring, toxicity, urlfilter


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.leaks(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = linededup.dedup_lines(_table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_removed", F.md5("kept").alias("kept_md5"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.url_verdicts(_table(spark, sf_dir, "pages"), _table(spark, sf_dir, "labels"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = (_table(spark, sf_dir, t) for t in ("documents", "labels"))
    fold = F.crc32(F.col("doc_id").cast("string")) % 5
    scores = toxicity.toxicity(docs, toxicity.train(docs, labels, fold != 0))
    return scores.select("doc_id", (fold == 0).alias("held_out"), "score", "predicted")


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.taken_words(_table(spark, sf_dir, "documents"))


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.dedup_substrings(_table(spark, sf_dir, "documents"), 50).drop("kept")


def op7_binary_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    from fedgraph import _tokenizer_assets

    docs = _table(spark, sf_dir, "documents")
    return binrecords.read_records(binrecords.write_records(docs, _tokenizer_assets.path("word_bpe_49k.json")))


def op8_bagminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bagminhash.near_duplicates(_table(spark, sf_dir, "documents"), 5, 0.8)


def op9_permutation_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return permindex.nearest(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, 5)


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    fold = F.crc32(F.col("doc_id").cast("string")) % 3
    found = langid.languages(docs, langid.train(docs, fold != 1))
    return found.select("doc_id", (fold == 1).alias("held_out"), "lang_pred", "score")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_decontamination, op2_line_dedup, op3_url_filter, op4_toxicity, op5_mixing, op6_substring_dedup, op7_binary_records, op8_bagminhash, op9_permutation_index, op10_language_id)}


def oracle_sql() -> dict[str, str]:
    return {"op2_line_dedup": linededup.ORACLE, "op3_url_filter": urlfilter.ORACLE, "op6_substring_dedup": substring.ORACLE, "op8_bagminhash": bagminhash.ORACLE}
