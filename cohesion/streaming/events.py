"""Event streams: windowed counts, and edges from members active in the same window."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import shared_dir


def source(spark: SparkSession, d: str, watermark: str = "1 hour") -> DataFrame:
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def windowed(events: DataFrame, length: str = "1 hour") -> DataFrame:
    """Counts by tumbling window and event type."""
    return events.groupBy(F.window("ts", length).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("hour"), "event_type", "n")


def drain(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what its source holds now and returns the result table.

    `complete` keeps the last batch's table, `append` all batches; a batch that is run again overwrites its own folder.
    """
    spark, root = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/cohesion-stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, batch_id: int):
        batch.write.mode("overwrite").parquet(f"{root}/out" if mode == "complete" else f"{root}/out/batch={batch_id}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/out").select(stream.columns)


def hourly(spark: SparkSession, d: str) -> DataFrame:
    return drain(windowed(source(spark, d)), "complete")


def sliding(spark: SparkSession, d: str) -> DataFrame:
    """Counts by windows of one hour that begin each half hour."""
    x = source(spark, d).groupBy(F.window("ts", "1 hour", "30 minutes").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(x.select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n"), "complete")


def sessions(spark: SparkSession, d: str) -> DataFrame:
    """Events of a user with less than half an hour between them."""
    x = source(spark, d).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drain(x.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "complete")


def deduplicated(spark: SparkSession, d: str, watermark: str = "10000 days") -> DataFrame:
    """Each (user, event type) once within the watermark; state older than it is dropped."""
    return drain(source(spark, d, watermark).dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"), "append")


def coactive_edges(spark: SparkSession, d: str) -> DataFrame:
    """Weights of edges between users active in the same hour with the same type, by a join of the stream with itself."""
    x = source(spark, d).withColumn("hour", F.date_trunc("hour", "ts")).select("hour", "ts", "event_type", "user_id").dropDuplicates(["hour", "event_type", "user_id"])
    a, b = (x.select("hour", "event_type", F.col("user_id").alias(n), F.col("ts").alias(f"ts_{n}")) for n in ("src", "dst"))
    pairs = a.join(b, ["hour", "event_type"]).where("src < dst").select("hour", "event_type", "src", "dst")
    return drain(pairs, "append").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))


def user_totals(spark: SparkSession, d: str) -> DataFrame:
    """Events and their total value of each user, kept as a state of two numbers by a function of the user's new rows."""
    import pandas as pd

    def update(key, frames, state):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    out = source(spark, d).select("user_id", "value").groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, total double", "n long, total double", "update", "NoTimeout")
    # of a user's rows the one with most events is the last
    got = drain(out, "update").groupBy("user_id").agg(F.max_by("total", "n").alias("total"), F.max("n").alias("n"))
    return got.select("user_id", "n", F.round("total", 2).alias("total"))


def levelled(spark: SparkSession, d: str, k: int = 3, passes: int = 2, per_batch: int = 1) -> DataFrame:
    """Each batch's edges join the graph, which is then levelled from zero: earlier loads spread cliques that may have changed.

    The batch's id names its folder, so a batch that runs again replaces its own edges. Returns the report after the last batch.
    """
    from ..operators import cliques, extract, graph, level

    root = f"{shared_dir(spark)}/cohesion-graph-{uuid.uuid4().hex}"
    pages = spark.readStream.schema(spark.read.parquet(f"{d}/pages.parquet").schema).option("pathGlobFilter", "pages.parquet").option("maxFilesPerTrigger", per_batch).parquet(d)

    def grow(batch: DataFrame, batch_id: int):
        links = batch.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("m"))
        named = graph.project(links, "page_id", "m", 1)
        named.select(F.xxhash64("src").alias("src"), F.xxhash64("dst").alias("dst")).write.mode("overwrite").parquet(f"{root}/edges/batch={batch_id}")
        edges = graph.canonical_edges(spark.read.parquet(f"{root}/edges").select("src", "dst"))
        loads = level.blocked(edges, k, passes, 2, 2)
        extract.report_stream(cliques.egos(edges), loads, k, passes).write.mode("overwrite").parquet(f"{root}/report/batch={batch_id}")

    pages.writeStream.option("checkpointLocation", f"{root}/state").trigger(availableNow=True).foreachBatch(grow).start().awaitTermination()
    got = spark.read.parquet(f"{root}/report")
    return got.where(F.col("batch") == got.agg(F.max("batch")).first()[0]).drop("batch")
