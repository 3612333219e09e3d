"""Corpus pipeline: quality, line dedup, near-duplicate join, source mix, packing; each stage works on all that its predecessor kept.

Defined results: texts are taken whole at any length; columns whose names clash with a stage's own pass through; an
empty table gives an empty one.  The first stage judges null and empty texts by their score as any other and every repeated row
alike.  The second keeps every row, a null text as null.  The third keeps one row of equal texts, texts without words
among them; a null id stays only where its class has no other.  The fourth takes nothing of texts without words and each
repeated row on its own.  The last packs every row, a text without tokens as its closing id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grainmine.llm import jaccard, lines, mixing, packing, quality
from grainmine.llm.common import read, shared_dir
from grainmine.sources.storage import delete_folder


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier calls good with at least even odds."""
    return quality.keep_good(docs, quality.fit(docs, read(spark, sf_dir, "labels")))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines of recurring templates; n_chars follows the text."""
    kept = lines.drop_recurring_lines(docs)
    return kept.withColumn("n_chars", F.when(F.col("ld_dropped") > 0, F.length("text").cast("bigint")).otherwise(F.col("n_chars"))).select(*docs.columns)


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates."""
    return jaccard.keep_one(docs)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Nine tenths of all words, dealt to the sources by weights 5, 2, 1; no document twice."""
    return mixing.apply_mix(docs, share=0.9, max_repeats=1)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in their sequences."""
    return packing.pack_documents(docs)


STAGES = [
    ("quality_classifier", quality_classifier),
    ("line_dedup", line_dedup),
    ("ngram_jaccard_join", ngram_jaccard_join),
    ("source_mixing", source_mixing),
    ("packing", packing_stage),
]

#: Compression, forests and tokens have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, spent = read(spark, sf_dir, "documents"), None
    for _, stage in STAGES:
        path = shared_dir(spark)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if spent is not None:
            delete_folder(spark, spent)
        spent = path
    return docs
