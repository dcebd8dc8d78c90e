"""A training corpus from raw documents in five stages, each a written table that the next one reads.

Quality classifier, line deduplication, SimHash near-duplicates, mixing to target weights and best-fit
packing. Every stage takes (spark, docs, sf_dir), works on all of docs, and returns the columns of
documents; the last one returns the places of the documents' pieces in sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailmine.llm import lines, mixing, packing, quality, simhash
from trailmine.llm.queries import mixing_model, quality_model, word_tokenizer
from trailmine.llm.shared import Scratch


def select_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ordinal model gives an even chance or more of good quality; the others go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    judged = quality.score(docs, quality_model(docs, labels))
    return judged.where("accepted").select(*docs.columns)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that an earlier line equals but for one edit at most; copies, of which nothing is left, go."""
    out = lines.deduplicate(spark, docs).where((F.col("_dropped") == 0) | (F.col("text") != ""))
    counted = {"n_chars": F.coalesce(F.length("text"), F.lit(0)).cast("long")} if "n_chars" in docs.columns else {}
    return out.withColumns(counted).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component, over shingles of five words.

    Fingerprints within four bits link, and all texts of a Jaccard similarity of 0.8 or more, of which
    most are further apart than that.
    """
    return simhash.keep_one(spark, docs, words=5, radius=4, extra=2, jaccard=0.8).select(*docs.columns)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix to the target weights says; rates start at one, so none is dropped for the mix."""
    everything, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    return mixing.draw(docs, mixing_model(spark, docs, everything, labels)).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document lies in sequences of 4096 tokens."""
    return packing.pack(spark, docs, word_tokenizer())


STAGES = [
    ("quality classifier", select_quality),
    ("line dedup", drop_lines),
    ("simhash near-dedup", drop_near_duplicates),
    ("mixing to target weights", mix),
    ("best-fit packing", pack),
]

#: Hashed text, trained models and tokenizers are not SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), "documents")
    return STAGES[-1][1](spark, docs, sf_dir)
