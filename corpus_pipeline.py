"""The corpus pipeline: stages that each apply one operator to all that its predecessor kept.

Toxic documents go; boilerplate lines leave the texts of the rest; one document of each group
of near-duplicates stays (the smallest id; rows without an id stay); documents that overlap
the benchmark go; what is left is encoded.  All stages but the last return the columns of
their input.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.llm import bpe, decontam, line_dedup, minhash, toxicity
from dupest.llm.queries import word_bpe_path
from dupest.llm.shared import read, without_ids
from dupest.sources.storage import kept


def not_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not predicted toxic."""
    return toxicity.without_toxic(docs, read(spark, sf_dir, "labels"))


def own_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without their source's boilerplate lines."""
    out = line_dedup.drop_boilerplate(docs).select(docs.columns)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest document of each group of near-duplicates."""
    return without_ids(docs, "doc_id", minhash.near_duplicates(docs).where("not kept").select("doc_id"))


def not_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that overlap no benchmark item."""
    return decontam.decontaminate(docs, read(spark, sf_dir, "benchmark")).select(docs.columns)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of what is left."""
    return bpe.encode_documents(docs, word_bpe_path())


STAGES = [("toxicity", not_toxic), ("line dedup", own_lines), ("near duplicates", one_of_each), ("decontamination", not_benchmark), ("BPE", encoded)]
#: Toxicity scores and the vocabulary's merges are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = kept(docs, name.replace(" ", "-"))
    return docs
