"""The operators applied to their whole tables, with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import contamination, embeddings, language, licences, lines, neardup, pages, pii, quality, tokens
from .common import crc_part, table


def tokenizer_file() -> str:
    from stripeskip import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"))


def op2_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = language.train(docs, crc_part("doc_id", 4) != 2)
    held = docs.select("doc_id", F.coalesce(crc_part("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "text")
    return language.identify(held, model, keep=("held_out",)).select("doc_id", "held_out", "lang_pred", "score", "ambiguous")


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find_personal_data(table(spark, sf_dir, "documents"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.dedup_lines(table(spark, sf_dir, "documents")).select("doc_id", "text", "n_lines", "n_dropped")


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.encode_documents(table(spark, sf_dir, "documents"), tokenizer_file())


def op6_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pages.extract(table(spark, sf_dir, "pages"))


def op7_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_duplicates(table(spark, sf_dir, "embeddings"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality.train(docs, table(spark, sf_dir, "labels"), crc_part("doc_id", 5) != 0)
    held = F.coalesce(crc_part("doc_id", 5) == 0, F.lit(False))
    return quality.score(docs, model).select("doc_id", held.alias("held_out"), "score", "predicted")


def op9_contamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination.find_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan_licences(table(spark, sf_dir, "documents"))


QUERIES = {"op1_ngram_join": op1_ngram_join, "op2_language": op2_language, "op3_personal_data": op3_personal_data, "op4_line_dedup": op4_line_dedup, "op5_bpe": op5_bpe, "op6_main_text": op6_main_text, "op7_embeddings": op7_embeddings, "op8_quality": op8_quality, "op9_contamination": op9_contamination, "op10_licences": op10_licences}
ORACLES: dict[str, str] = {"op4_line_dedup": lines.ORACLE, "op7_embeddings": embeddings.ORACLE, "op9_contamination": contamination.ORACLE}
