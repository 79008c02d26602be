"""From raw documents to balanced training shards: five stages, each an operator of the llm subpackage.

A stage takes (spark, docs, sf_dir) and returns the documents it keeps; all but the last return the
columns they were given. run() writes each stage's result to the shared folder and reads it again, so
a lost executor costs one stage at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rolegraph.llm import decontamination, language, mixing, near_duplicates, sharding
from rolegraph.llm.common import Scratch, load


def _row(docs: DataFrame):
    return F.struct(*[docs[c] for c in docs.columns]).alias("row")


#: Languages that the training set takes.
LANGUAGES = ("de", "en", "es", "fr")


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in one of LANGUAGES stay, as told by their texts; those without a letter go, a null text among them.

    Null ids and languages, equal rows and ties are as in language.identify_language; a table without any
    language to learn from tells nothing apart, so none of its documents stays.
    """
    told = language.identify_language(docs, carry=[_row(docs)])
    return told.where(F.col("lang_pred").isin(*LANGUAGES)).select("row.*")


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: five-word shingles, similarity 0.8 or more.

    That of the least id stays, a null id last; of rows that agree in id and text one stays; texts
    without a word are alone and stay.
    """
    found = near_duplicates.near_duplicates(docs, shingle_words=5, percent=80)
    kept = found.where("kept").select("row_key").distinct()
    rows = docs.select(_row(docs), F.xxhash64(F.col("doc_id"), F.col("text")).alias("row_key"))
    return rows.join(kept, "row_key", "left_semi").dropDuplicates(["row_key"]).select("row.*")


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, in whatever order, go; null and empty texts stay, as all do without items."""
    told = decontamination.decontaminate(docs, load(spark, sf_dir, "benchmark"), carry=[_row(docs)])
    return told.where("kept").select("row.*")


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix takes it whole, up to three times; those without a word or not taken go.

    A null source is a source of its own; equal rows are taken each for itself.
    """
    mixed = mixing.mix_sources(docs, carry=True)
    copies = F.when(F.col("size") > 0, F.round(F.col("taken") / F.col("size")).cast("int")).otherwise(0)
    return mixed.withColumn("__n", copies).where("__n > 0").select("row", F.explode(F.sequence(F.lit(1), F.col("__n")))).select("row.*")


def sharding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with their shard and slot; an input column named size, shard or slot gives way. Equal rows have slots of their own."""
    placed = sharding.shard_documents(docs, carry=True)
    made = ["size", "shard", "slot"]
    return placed.select(*[F.col("row")[c].alias(c) for c in docs.columns if c not in made], *made)


STAGES = [
    ("language ID", language_stage),
    ("MinHash near-dedup", near_duplicate_stage),
    ("benchmark decontamination", decontamination_stage),
    ("mixing sources to target weights", mixing_stage),
    ("sharding", sharding_stage),
]

#: The first stages are no SQL; tests/llm holds run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    with Scratch(spark) as area:
        for _, stage in STAGES:
            docs = area.keep(stage(spark, docs, sf_dir))  # tables of earlier stages go
    return docs
