"""Corpus pipeline: filter, deduplicate, mix and segment documents.

Each stage takes (spark, docs, sf_dir) and returns a table; all but the last keep the columns
of documents. n_chars is kept true to the text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.llm import line_chunks, line_frequency, nbest_pieces, poisson_mix, simhash
from ccengine.scratch import stage


def _counted(docs: DataFrame, columns: list[str]) -> DataFrame:
    return docs.withColumn("n_chars", F.length("text").cast("long")).select(*columns)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the rules, without boilerplate lines of their host.

    A line in more than MIN_DOCS documents of a host is boilerplate however large the host is; exact
    copies are one document here, as a later stage keeps one of them.
    """
    return _counted(line_frequency.filter_documents(docs, host_share=0.0, copies_once=True), docs.columns)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without multi-line passages that occur earlier in the corpus: content-defined chunks, then what they leave."""
    return _counted(line_chunks.remove_passages(docs), docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return simhash.keep_one(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated so that all sources weigh the same, in random order."""
    return poisson_mix.mix(docs).select(*docs.columns)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Segmentation of every document, decoded again."""
    return nbest_pieces.digest(nbest_pieces.segment(docs.select("doc_id", "text")))


STAGES = [
    ("quality rules", quality_rules),
    ("line dedup", line_dedup),
    ("SimHash near-dedup", near_dedup),
    ("mixing sources to target weights", mixing),
    ("SentencePiece encoding and decoding", pieces),
]

#: XXH64 fingerprints and piece lattices have no SQL; a test holds run() against plain Python stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents; each one's table is stored before the next reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), "pipeline")
    return STAGES[-1][1](spark, docs, sf_dir)
