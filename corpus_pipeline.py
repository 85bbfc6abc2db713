"""A corpus from documents: quality, language, near copies, mixture, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.llm import dartmin, langid, mixing, packing, quality
from cohesion.llm.common import crc_mod, settle, short_batches, table


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score is at least 0.5; rows with null ids or texts are scored too."""
    short_batches(spark)
    labels = table(spark, sf_dir, "labels").where(crc_mod(F.col("doc_id"), 3) != 1)
    return quality.keep_good(docs, quality.fit(docs, labels))


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which some learned language is recognised (not `und`), whatever their id."""
    short_batches(spark)
    return langid.keep_known(docs, langid.fit(docs.where(~langid.held_out(docs))))


def no_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, of the smallest id, of each near-duplicate class; rows without an id stay."""
    short_batches(spark)
    return dartmin.keep_one(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole documents, as often as the mixture takes them, so that the words of their source's share are met; null ids take part."""
    short_batches(spark)
    return mixing.take_whole(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in windows; rows with null ids or texts are packed too."""
    short_batches(spark)
    return packing.pack(docs, room=60_000)  # by now the executor's JVM has grown to its heap; fewer words in memory cost time, no results


STAGES = [("quality", good_quality), ("language", known_language), ("near_copies", no_near_copies), ("mixture", mixed), ("packing", packed)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
