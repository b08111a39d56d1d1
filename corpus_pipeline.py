"""Corpus pipeline: quality, near-duplicates, repeated substrings, benchmark passages, token ids.

Each stage takes the documents its predecessor kept and works on all of them. All but the last return the columns
of ``documents``; the last returns the decoded text with its ids. A document that loses all its text to the
substring stage stays, with an empty text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagewrap.llm import bpe, decontaminate, quality, simhash, suffixdedup
from pagewrap.llm.common import Scratch, load

#: Near-duplicates: documents that share 4 of 5 (0.8) of their distinct five-word shingles.
NEAR = {"width": 5, "share": (4, 5)}


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not reject."""
    model = quality.fit(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))
    return quality.score(docs, model, out="__score").filter(F.col("__score") >= quality.THRESHOLD).drop("__score")


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of every group of near-duplicates."""
    return simhash.keep_one(docs, simhash.similar_rows(docs, **NEAR))


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without strings of 200 bytes that also occur elsewhere."""
    return suffixdedup.remove_repeats(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that share no window with the benchmark."""
    return decontaminate.remove_contaminated(docs, load(spark, sf_dir, "benchmark"))


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text, and the text that they decode to."""
    return bpe.encode_decode(docs).withColumn("n_tokens", F.size("ids").cast("bigint"))


STAGES = [("quality", good_quality), ("simhash", one_of_each_group), ("suffix", without_repeats), ("decontaminate", without_benchmark), ("bpe", token_ids)]
#: The classifier, the fingerprints' hash and the merges are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to ``documents``, each stage's rows written and read again."""
    scratch = Scratch(spark, "pipeline")
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = scratch.save(stage(spark, docs, sf_dir), name)
        scratch.release()
    return docs
