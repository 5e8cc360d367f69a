"""Corpus pipeline: language ID, near-duplicate join, repeated passages, benchmark leaks, mix.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; results go through Parquet in the
shared folder the session names, so a lost executor costs at most one stage's recomputation.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracekit.llm import common, decontam, langid, mixing, ngram_join, substring


def settle_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is settled; those without a letter (null, empty), in an unknown language or undecided go.

    Repeated rows are judged alike; an empty table gives an empty one.  Columns are those of the input, in this stage
    and in the next three.
    """
    return langid.accept(docs, langid.fit(docs))


def one_per_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of least id of each near-duplicate group; of rows that repeat an id, that of least text.

    Rows with a null id stay; texts without words are groups of their own.
    """
    return ngram_join.keep_one(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages that occur earlier; documents that lose every word go, those without words stay.

    Null ids count as last.  n_chars, where the input has it, follows the text.
    """
    out = substring.cut_text(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark passage; each row is judged by its own text, null and empty ones stay."""
    return decontam.drop_leaks(docs, common.read(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, with size, source_size, target, taken and epochs (how often).

    Rows without words are never taken; input columns of those names are replaced.
    """
    return mixing.mixed(docs)


STAGES = [
    ("language_id", settle_language),
    ("ngram_join", one_per_group),
    ("substring_dedup", cut_repeats),
    ("decontamination", drop_leaks),
    ("mixing", mix_sources),
]
#: Language ID is a model's verdict, which SQL cannot give; tests hold the stages to brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.read(spark, sf_dir, "documents")
    folder = f"{common.shared_folder(spark)}/corpus-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        path = f"{folder}/{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
