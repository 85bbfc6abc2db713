"""Small helpers: writing intermediate tables to the shared folder, binomials."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = tempfile.mkdtemp(prefix="cohesion-")
    atexit.register(shutil.rmtree, own, True)
    spark.conf.set("spark.checkpoint.dir", own)
    return own


def keep(df: DataFrame, by: str | None = None, tidy: bool = False) -> DataFrame:
    """Writes df to the shared folder and reads it back, which cuts lineage and survives lost executors; by: a column to lay folders out by.

    tidy: the shuffled files of this write are removed as it ends, not when the driver's JVM next collects garbage.
    """
    spark = df.sparkSession
    if tidy:
        name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
        before = spark.conf.get(name, "false")
        spark.conf.set(name, "true")
        try:
            return keep(df, by)
        finally:
            spark.conf.set(name, before)
    path = f"{shared_dir(spark)}/cohesion-graph-{uuid.uuid4().hex}"
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return spark.read.schema(df.schema).parquet(path).select(df.columns)


def binomial(n: Column, k: int) -> Column:
    """n over k as a double."""
    out = F.lit(1.0)
    for j in range(k):
        out = out * (n - j) / F.lit(float(j + 1))
    return F.when(n >= k, out).otherwise(0.0)
