"""The corpus pipeline: documents go through language, toxicity, lines, near copies and packing.

Each stage works on all rows that the one before kept. A row whose language is rejected (also a null text
or one without a letter), or whose text is toxic, goes; lines that repeat a line kept elsewhere go, and
documents with them that consist of nothing else; of near copies one stays; what is left is packed.
"""

from __future__ import annotations

from bitpyramid import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitpyramid.llm import langid, linededup, packing, simhash, toxicity
from bitpyramid.llm.common import staged


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text is in a known language; all columns as they were.

    Rows with a null or empty text, or one without a letter, go; equal rows stay or go together.
    """
    judged = langid.identify(docs, langid.learn(docs), prefix="_judged_")
    return judged.where(~F.col("_judged_rejected")).select(*[F.col(f"`{c}`") for c in docs.columns])


def not_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text isn't toxic; all columns as they were.

    Null and empty texts have no evidence and stay; equal rows stay or go together; unlabelled rows are scored too.
    """
    model = toxicity.learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    judged = toxicity.score(docs, model, prefix="_judged_")
    return judged.where(F.col("_judged_predicted") == 0).select(*[F.col(f"`{c}`") for c in docs.columns])


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without repeated lines; ``n_chars`` follows.

    Null and empty texts stay as they are; of equal texts under different ids only the first keeps its lines;
    rows equal in id and text keep the same lines.
    """
    return linededup.drop_repeated_lines(docs, similarity=0.8)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies: five-word shingles, similarity 0.8 or more.

    Null texts are empty, texts without words are copies of each other, and so are equal rows.
    """
    return simhash.keep_one(docs, words_in_shingle=5, similarity=0.8)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per piece with its place in a sequence of 4096 tokens.

    Null and empty texts are their end token; equal rows are packed once each; no rows give none.
    """
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), capacity=4096, end_id=1)


STAGES = [("language", language), ("toxicity", not_toxic), ("line_dedup", lines), ("near_dedup", near_copies), ("packing", packed)]

#: SQL can express none of the models behind the first stages; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
