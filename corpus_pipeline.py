"""A training corpus from raw documents, in five stages.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet
and read again as the next one's ``docs``. All but the last return the columns of documents.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchnn.llm import decontam, langid, mixing, sharding, simhash, similar
from sketchnn.llm.columns import crc32_remainder
from sketchnn.plans.storage import materialize

SHARDS = 8


def _any_columns(stage):
    """The stage with the columns it doesn't know under names that nothing else has, and back."""
    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        apart = [c if c in ("doc_id", "text", "lang", "source") else f"_column{i}" for i, c in enumerate(docs.columns)]
        return stage(spark, docs.toDF(*apart), sf_dir).toDF(*docs.columns)

    return run


@_any_columns
def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents written in languages that the labelled ones teach.

    Rejected: null, empty and letterless texts, and those whose words are likelier with all
    n-grams alike than under any mixture of the languages (``fit`` below 0: letters in no
    order, scripts never learnt). Without any label all texts with a letter stay. Whole
    texts count; repeated rows share their fate; an empty table gives an empty one.
    """
    model = langid.train(docs.filter(crc32_remainder(F.col("doc_id"), 4) != 2))
    if not model.languages:
        return docs.filter(F.regexp_like(F.col("text"), F.lit(r"\p{L}")))
    found = langid.predict(docs, model)
    return found.filter((F.col("lang_pred") != langid.UNDETERMINED) & (F.col("fit") >= 0)).select(*docs.columns)


@_any_columns
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near fingerprints (4 words, 4 bits): op10's rule as a stage. Not one of STAGES."""
    return simhash.keep_one(docs)


@_any_columns
def similarity_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

    Candidates come from the covering SimHash tables and, for pairs beyond their radius,
    from minhash bands. Of a group the row of the smallest doc_id stays, null last; texts
    without words are one group; of rows repeated in full one stays; an empty table gives an empty one.
    """
    return similar.keep_one(docs)


@_any_columns
def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of the benchmark. Null and empty texts hold none; repeated rows go or stay together; an empty table gives an empty one."""
    return decontam.without_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


@_any_columns
def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as its source's share of the mix asks for. Null is a source like any other; texts without words take no room and stay as their source's whole epochs say; alike rows count each; an empty table gives an empty one."""
    return mixing.repeat_rows(mixing.mix(docs), docs.columns)


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each row of the mix goes: its shard by its doc_id, and its place there. Null ids share one shard, null texts have size 1, repeated rows get slots of their own; an empty table gives an empty result."""
    return sharding.shard_report(docs, SHARDS)


STAGES = [
    ("language_id", language_id),
    ("near_dedup", similarity_dedup),
    ("decontaminate", decontaminate),
    ("mix_sources", mix_sources),
    ("shard", shard),
]

#: SQL can't express the first stage's model; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
