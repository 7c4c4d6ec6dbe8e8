"""The registered queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from bitpyramid import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitpyramid.llm import bytebpe, digest, htmltext, langid, linededup, lmscore, packing, simhash, toxicity, vafile
from bitpyramid.llm.common import read


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per line that isn't blank: its class, named by the line that stays, and whether it is that line."""
    found = linededup.line_classes(read(spark, sf_dir, "documents"))
    return found.select("doc_id", "line_no", "n_chars", "class_doc_id", "class_line_no", "kept")


def op2_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest.digests_with_next(read(spark, sf_dir, "documents"))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bytebpe.coded_digests(read(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(read(spark, sf_dir, "documents"), words_in_shingle=4, distance=4)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vafile.top_k_of_every(read(spark, sf_dir, "embeddings"), every=20, k=20)


def op6_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lmscore.scores(read(spark, sf_dir, "documents"))


def op7_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmltext.extract(read(spark, sf_dir, "pages"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(read(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), capacity=4096, end_id=1)


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.predicted(read(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.scored(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_line_dedup, op2_digest, op3_byte_bpe, op4_simhash, op5_top_k, op6_lm_score, op7_html_text, op8_packing, op9_language, op10_toxicity)}

ORACLE_SQL: dict[str, str] = {"op5_top_k": vafile.SQL}
