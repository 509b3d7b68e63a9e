"""Streams over the events table, run to their end with an available-now trigger and read back as tables."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.runtime import shared_dir


def stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table as a stream of its files."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", 1).parquet(sf_dir)


def finish(out: DataFrame, label: str, mode: str = "append") -> DataFrame:
    """Run a stream to its end into a Parquet sink (complete results through ``foreachBatch``) and read what it wrote."""
    spark = out.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex[:8]}"
    writer = out.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}/checkpoint").outputMode(mode)
    if mode == "append":
        writer.format("parquet").option("path", f"{path}/data").start().awaitTermination()
    else:
        writer.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{path}/data")).start().awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{path}/data")


def counts(events: DataFrame, window: Column, keys: list[str]) -> DataFrame:
    return events.groupBy(window.alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n")


def timed(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)


def maintain_stream(changes: DataFrame, apply: Callable[[DataFrame, int], None], label: str) -> None:
    """Hand each micro-batch of changes to ``apply``; the batch number lets it skip a batch that was applied before a restart."""
    spark = changes.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex[:8]}"
    changes.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}/checkpoint").foreachBatch(apply).start().awaitTermination()
