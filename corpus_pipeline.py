"""Corpus pipeline: the stages in order, each over all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from issuetext.llm import decontaminate, line_dedup, near_copies as copies, quality, queries
from issuetext.plans.storage import forget, settled


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the line field predicts to be of low quality."""
    field = queries.quality_field(docs, queries.table(spark, sf_dir, "labels").select("doc_id", "quality"))
    good = quality.score_documents(docs.select("*"), field).where(F.col("score") >= queries.GOOD)
    return good.select(*docs.columns)


def line_blocks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Deletes blocks that an earlier document holds; a document that loses all its text goes."""
    kept = line_dedup.deduplicate_lines(docs).where("not (removed_lines > 0 and text = '')")
    chars = F.when(F.col("removed_lines") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return kept.withColumn("n_chars", chars).select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies: SimHash and band candidates, five-word similarity 0.8 or more."""
    return copies.keep_one(docs)


def benchmark_free(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents in which a benchmark window occurs."""
    return decontaminate.decontaminated(docs, queries.table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document left, and their decoding, as digests."""
    return queries.encoded(docs)


STAGES = [
    ("quality", quality_filter),
    ("line_dedup", line_blocks),
    ("simhash_near_dedup", near_copies),
    ("decontaminate", benchmark_free),
    ("byte_bpe", encode),
]

#: The trained quality stage and the alignment are not expressible in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's result over the documents of sf_dir; every stage's table is written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for nth, (name, stage) in enumerate(STAGES[:-1]):
        before, docs = docs, settled(lambda stage=stage, docs=docs: stage(spark, docs, sf_dir), name)
        if nth:
            forget(before)
    return STAGES[-1][1](spark, docs, sf_dir)
