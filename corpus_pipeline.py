"""The corpus pipeline: quality, line dedup, near-duplicates, mixing, BPE, each over all that the one before kept.

All stages but the last return the columns of documents. Null texts count as empty throughout; empty texts pass
the quality stage, hold no boilerplate and have no near-duplicates, and the mixing stage, which spends tokens,
never picks them. Repeated rows of one id count as one document in the near-duplicate stage and stay together.
Mixing allows one epoch, so no document comes twice.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearest_groups.llm import bpe, line_dedup, mixing, near_dup, quality

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _columns(docs: DataFrame) -> DataFrame:
    """The columns of documents, with the length as it is now."""
    return docs.withColumn("n_chars", F.length(F.coalesce("text", F.lit(""))).cast("bigint")).select(*COLUMNS)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the scorer takes for junk go."""
    return _columns(quality.keep_fine(docs.select(*COLUMNS)))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that many sites share stay in one place only."""
    return _columns(line_dedup.dedup_lines(docs.select(*COLUMNS)))


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays, the one of smallest id: five-word shingles, similarity 0.8."""
    found = near_dup.near_classes(docs, words_each=5, percent=80)
    gone = found.where("doc_id <> component_id").select("doc_id").distinct()
    return _columns(docs.select(*COLUMNS).join(gone.hint("shuffle_hash"), "doc_id", "left_anti"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Half of all tokens, shared out over domains, languages and sources; one epoch."""
    return _columns(mixing.mix(docs.select(*COLUMNS), share=0.5, max_epochs=1))


def bpe_stage(spark: SparkSession, docs: DataFrame, sf_dir: str, tokenizer_path: str | None = None) -> DataFrame:
    """Ids of every whole text, their number, and a digest of the text that they decode to."""
    if tokenizer_path is None:
        from nearest_groups import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    coded = bpe.encode_documents(docs, tokenizer_path, decoded=True)
    return coded.select("doc_id", F.size("ids").cast("bigint").alias("n_tokens"), "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [("quality", quality_stage), ("lines", line_stage), ("near duplicates", near_stage), ("mixing", mixing_stage), ("bpe", bpe_stage)]
#: The first stage learns a model, so no SQL gives its rows; tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
