"""The queries of the ten operators over the given tables, and SQL where it can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bitsliced, dartmin, fingerprints, hostsuffix, idpacking, langid, licenses, mixing, packing, quality
from .common import table


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint(table(spark, sf_dir, "documents"))


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op4_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bitsliced.search(table(spark, sf_dir, "embeddings"))


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents lie at source / thousand of the id / id; those of one line speak for their folder."""
    d = table(spark, sf_dir, "documents")
    path = F.concat_ws("/", F.coalesce("source", F.lit("none")), F.floor(F.col("doc_id") / 1000).cast("string"), F.col("doc_id").cast("string"))
    got = licenses.scan(d.select(path.alias("path"), "text"), ~F.trim("text").contains("\n"))
    return got.select(F.element_at(F.split("path", "/"), -1).cast("long").alias("doc_id"), "license", F.round("cosine", 6).alias("cosine"), "origin", "license_folder")


def op6_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_idpacking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return idpacking.round_trip(table(spark, sf_dir, "documents"))


def op9_dartminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dartmin.near_duplicates(table(spark, sf_dir, "documents"))


def op10_hosttext(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hostsuffix.extract(table(spark, sf_dir, "pages"))


QUERIES = {f.__name__: f for f in (op1_packing, op2_fingerprints, op3_mixing, op4_topk, op5_licenses, op6_langid, op7_quality, op8_idpacking, op9_dartminhash, op10_hosttext)}

SQL = {
    "op4_topk": """
WITH q AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v
  FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT a.vec_id AS query_id, b.vec_id AS vec_id, CAST(list_dot_product(CAST(a.v AS DOUBLE[]), CAST(b.v AS DOUBLE[])) AS BIGINT) AS score
  FROM q a JOIN q b ON a.vec_id <> b.vec_id AND a.vec_id % 50 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
""",
}
