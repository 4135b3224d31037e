"""Cleaning pipeline over documents: each stage works on what its predecessor kept, written as Parquet and read again.

A document whose text is null, empty or blank is scored like any other, by the classifier's bias; it is near to none, loses nothing to substring dedup, has size 0 in the mix, and is packed as its end id alone if it is
kept. Null ids, languages and sources stay as they are. Rows that repeat an id and text stand or fall together up to the mix, which copies each; ties go to the smaller id. Very long texts are processed whole. Extra columns
pass through all stages but the last, whatever their names, unless a stage's operator sets them (see its ADDED columns). An empty table gives an empty result."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bicores.llm import minhash, mixing, packing, quality, substring
from bicores.llm.store import persisted


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier doesn't reject: those with a score of 0.3 or more."""
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.scored(docs, model, out_col="_score").where("_score >= 0.3").select(*docs.columns)


def keep_one_of_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each group of near-duplicates."""
    return minhash.dedup(docs).where("kept").select(*docs.columns)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the sentences that an earlier place has; n_chars follows the text, and documents that lose all of it go."""
    cut = substring.dedup(docs).withColumn("n_chars", F.when(F.col("removed").isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long")))
    return cut.where("removed is null or trim(text) <> ''").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return mixing.emit(mixing.mix(docs), docs.columns)


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in windows of token ids."""
    return packing.pack(docs)


STAGES = [
    ("quality classifier", keep_quality),
    ("MinHash near-dedup", keep_one_of_near),
    ("substring dedup", cut_repeats),
    ("mixing sources to target weights", mix_sources),
    ("packing", pack_windows),
]

#: Learned scores and subword ids are beyond SQL; tests hold the pipeline against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        docs = persisted(out) if k + 1 < len(STAGES) else out
    return docs
