"""The ``opN_`` queries over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.llm import bpe, decontam, line_dedup, minhash, pii, quality, sql, token_file, toxicity, url_filter, warc
from dupest.llm.shared import read


def word_bpe_path() -> str:
    from dupest import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(read(spark, sf_dir, "documents")).drop("clean_text")


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.overlaps(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op2_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(read(spark, sf_dir, "documents"), word_bpe_path(), with_ids=False)


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_file.token_files(read(spark, sf_dir, "documents"), word_bpe_path())


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and digests of the spans that ``find_pii`` finds."""
    found = pii.find_pii(read(spark, sf_dir, "documents"))

    def of(*kinds: str):
        return F.filter("spans", lambda s: s["kind"].isin(*kinds))

    return found.select(
        "doc_id",
        *[F.size(of(k)).cast("long").alias(f"n_{k}") for k in pii.BASE],
        F.sha2(pii.listed(of(*pii.BASE)), 256).alias("base_sha256"),
        pii.listed(F.col("spans")).alias("spans"),
        F.array_join(F.transform("spans", lambda s: s["score"].cast("string")), ",").alias("scores"),
    )


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each document of a source loses, and the digest of its cleaned text."""
    cleaned = line_dedup.drop_boilerplate(read(spark, sf_dir, "documents"))
    return cleaned.select("doc_id", "source", "n_lines", "n_dropped", F.md5("text").alias("text_md5"))


def op9_warc_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archive of all pages and a replica damaged on purpose (pages with id % 211 = 7), audited."""
    return warc.fixity(read(spark, sf_dir, "pages"), flip_every=211)


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(read(spark, sf_dir, "documents"), k=3, percent=85)


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.judge(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge_urls(read(spark, sf_dir, "pages")).drop("pattern")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, f in globals().items() if name.startswith("op") and name[2].isdigit()}


def oracle_sql() -> dict[str, str]:
    return {"op1_quality": sql.op1(), "op4_decontamination": sql.op4(), "op6_line_dedup": sql.op6(), "op8_url_filter": sql.op8(), "op9_warc_fixity": sql.op9()}
