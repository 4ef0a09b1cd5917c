"""A corpus pipeline over ``documents``: five stages, each on all that its predecessor kept.

Stages take (spark, docs, sf_dir) and return a DataFrame, which ``run`` writes as Parquet and reads again for the next stage. All but the last return the
columns of ``documents``; the last returns what is known of the kept documents' tokens.

Null and empty texts go in the first stage, as they have no letter. Rows that repeat a doc_id and text all stay or all go: equal lines at one
place are one line, and a class of near duplicates keeps every row of its least id. An empty table gives an empty
result; extra columns pass through all stages but the last.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stripeskip.llm import contamination, language, lines, neardup, tokens
from stripeskip.llm.common import crc_part, materialise, table
from stripeskip.llm.queries import tokenizer_file

#: A document goes if its best language has less than this score, which only very short or mixed texts have.
LEAST_LANGUAGE_SCORE = 0.4


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents go if their text is null or has no letter, or if no language stands out. Kept rows don't change.

    The model learns from the stage's own input, as op2 does.
    """
    model = language.train(docs, crc_part("doc_id", 4) != 2)
    return language.keep_identified(docs, model, LEAST_LANGUAGE_SCORE)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that repeat an earlier line go; a document that has no line left goes with them. n_chars is counted anew where lines went."""
    out = lines.dedup_lines(docs)
    left = F.coalesce(F.length(F.trim(F.regexp_replace("text", r"\s", ""))) > 0, F.lit(False)) | (F.col("n_dropped") == 0)
    length = F.when(F.col("n_dropped") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    return out.where(left).withColumn("n_chars", length).select(docs.columns)


def ngram_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays, that with the least doc_id. Rows with a null id or without words stay."""
    return neardup.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go. Rows with a null id or text stay; items with null or blank text are in no document."""
    return contamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded text, a row for each row; null texts count as empty."""
    return tokens.encode_documents(docs, tokenizer_file())


STAGES = [("language_id", language_id), ("line_dedup", line_dedup), ("ngram_join", ngram_join), ("decontaminate", decontaminate), ("bpe", bpe)]
#: Language identification and BPE can't be told in SQL; tests hold ``run`` against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage_{name}")
    return docs


QUERIES = {"pipeline": run}
ORACLES = {} if ORACLE_SQL is None else {"pipeline": ORACLE_SQL}
