"""A corpus pipeline of five stages, each over all that the one before it kept.

Every stage reads ``doc_id`` and ``text`` (the first also ``lang``) and keeps all columns of
its input but for the last. Rows without a text go in the first stage. Repeated rows are
judged alike; near duplicates that share a doc_id are one document and stay together. Empty
tables give empty tables. Columns may have any names: those a stage makes for itself step
aside, save ``n_chars``, which follows a cut text where the table has it.
"""

from __future__ import annotations

import uuid

from ladders import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ladders.llm import langid, line_dedup, near_dedup, packing, quality
from ladders.llm.common import shared_folder, unused


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can be told; null, empty and letterless texts go.

    The model is fitted on the labelled rows; a table without any keeps nothing.
    """
    return langid.keep_identified(docs, langid.fit(docs))


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents inside the compression bands, with 50 words or more that mostly do not repeat; null texts go."""
    return quality.keep_good(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without later copies of runs of lines; a text left without a word goes.

    Texts that lose nothing stay as they are, null and empty ones among them; ``n_chars``
    is counted anew where a text was cut.
    """
    lines, lost = unused(docs, "lines", "lost")
    cut = line_dedup.drop_repeated_lines(docs, counts=(lines, lost))
    left = cut.where((F.col(lost) == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    if "n_chars" in docs.columns:
        left = left.withColumn("n_chars", F.when(F.col(lost) > 0, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return left.select(*[f"`{c}`" for c in docs.columns])


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: five words, similarity 0.8 or more.

    Texts without words are like nothing and stay; so do rows without a doc_id.
    """
    return near_dedup.drop_near_duplicates(docs, width=5, percent=80)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences and their places; a null text would be its end id alone."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("language_id", language), ("quality_rules", rules), ("line_dedup", lines), ("near_dedup", near), ("best_fit_packing", packed)]

#: Tokenising cannot be expressed in SQL; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of ``sf_dir``; each result is written and read again."""
    folder = f"{shared_folder(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
