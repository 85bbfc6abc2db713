"""Edge lists in text formats and columnar files, with declared schemas; partitioned, bucketed and partly overwritten tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import shared_dir

EDGES = "src long, dst long"


def fresh(spark: SparkSession, kind: str) -> str:
    """A new path in the shared folder, deleted when the driver ends."""
    path = f"{shared_dir(spark)}/cohesion-{kind}-{uuid.uuid4().hex}"
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return path


def table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """(src, dst) from csv, json, orc, parquet, or text with two numbers a line; lines that begin with # are left out of text."""
    if form == "text":
        parts = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != ""))
        return lines.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"))
    return spark.read.schema(EDGES).format(form).load(path)


def write_edges(edges: DataFrame, path: str, form: str = "parquet") -> None:
    """Text formats are written in gzip, which leaves a fraction of them on disk."""
    if form == "text":
        edges.select(F.concat_ws(" ", "src", "dst").alias("value")).write.option("compression", "gzip").text(path)
    elif form in ("csv", "json"):
        edges.select("src", "dst").write.option("compression", "gzip").format(form).save(path)
    else:
        edges.select("src", "dst").write.format(form).save(path)


def through(edges: DataFrame, form: str) -> DataFrame:
    """edges written in a format and read again."""
    path = fresh(edges.sparkSession, form)
    write_edges(edges, path, form)
    return read_edges(edges.sparkSession, path, form)


def write_partitioned(df: DataFrame, path: str, by: str, mode: str = "errorifexists") -> None:
    """One folder for each value of `by`; its rows are brought together first, so a folder gets few files."""
    df.repartition(by).write.mode(mode).partitionBy(by).parquet(path)


def overwrite_partitions(df: DataFrame, path: str, by: str) -> None:
    """Replaces only the folders of the values that df holds."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(by).parquet(path)


def write_bucketed(df: DataFrame, name: str, by: str, buckets: int = 16) -> DataFrame:
    """A table bucketed and sorted by `by`: joins and groups on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).option("path", fresh(df.sparkSession, name)).saveAsTable(name)
    return df.sparkSession.table(name)
