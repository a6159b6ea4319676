"""A training corpus from raw documents: judge, drop near-duplicates, cut repeated passages, drop what holds benchmark items, encode."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.llm import bpe, decontaminate, nearcopies, quality, suffix
from livejoin.llm.common import table, written

#: The stages can't be expressed in SQL (a fitted scorer, fingerprints, byte-pair encoding).
ORACLE_SQL = None


def judged(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go; null and blank texts are among them."""
    return quality.classify(docs).where("kept").select(*docs.columns)


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates (texts whose five-word shingles have a Jaccard similarity of 0.8 or more, and what they link) one row stays, that of least id; a null id counts as larger than all others. Rows of one id with different texts are rows of their own."""
    return nearcopies.without_near_copies(docs)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that stand in a document of smaller id are cut out; a character that a cut divides goes too. n_chars is that of what is left."""
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    found = suffix.remove_repeats(docs, carry=others, as_text=True).withColumnsRenamed({"id": "doc_id", "kept": "text"})
    if "n_chars" in others:
        found = found.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return found.select(*docs.columns)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go, rows of their own being told apart by id and text, so that a row without an id goes or stays by its own text."""
    return decontaminate.without_contaminated(docs, table(spark, sf_dir, "benchmark"))


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token count and digests of ids and decoded text for each document."""
    return bpe.digests(docs)


STAGES = [("quality classifier", judged), ("SimHash near-dedup", distinct), ("suffix-array dedup", without_repeats), ("benchmark decontamination", decontaminated), ("BPE encoding and decoding", encoded)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, f"stage{k + 1}")
    return docs
