"""Structured Streaming: progressive answers, windows, late rows, and maintenance of stratified samples."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hashing import z_of
from ..operators import strata
from ..sources.shared import scratch

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def as_stream(spark: SparkSession, rows: DataFrame, files: int = 4, per_trigger: int = 1) -> DataFrame:
    """The rows as a file stream: written as ``files`` files, read a few at a time."""
    path = scratch(spark, "stream")
    rows.select(*[F.col(f.name).cast(f.dataType) for f in EVENTS]).repartition(files).write.parquet(path)
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path)


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a streaming query over all that is there, into a Parquet table (append) or by whole results (complete)."""
    spark = stream.sparkSession
    out, mark = scratch(spark, "sink"), scratch(spark, "marks")
    if mode == "append":
        writer = stream.writeStream.format("parquet").option("path", out).outputMode("append")
    else:
        writer = stream.writeStream.foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(out)).outputMode(mode)
    writer.option("checkpointLocation", mark).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def late_rows(spark: SparkSession, rows: DataFrame, later: DataFrame, kind: str = "tumbling") -> tuple[DataFrame, int]:
    """Windows over ``rows`` and then ``later``, and how many rows came after the watermark had closed their window."""
    path, out, mark = scratch(spark, "stream"), scratch(spark, "sink"), scratch(spark, "marks")
    last = rows.orderBy(F.desc("ts")).limit(1)  # a batch in between: rows are late by the watermark of the batch before
    for part in (rows, last, later):  # one file each, read in this order
        part.select(*[F.col(f.name).cast(f.dataType) for f in EVENTS]).coalesce(1).write.mode("append").parquet(path)
    stream = windowed(spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(path), kind)
    run = stream.writeStream.format("parquet").option("path", out).outputMode("append").option("checkpointLocation", mark).trigger(availableNow=True).start()
    run.awaitTermination()
    dropped = sum(op["numRowsDroppedByWatermark"] for p in run.recentProgress for op in p["stateOperators"])
    return spark.read.schema(stream.schema).parquet(out), int(dropped)


def progressive_average(stream: DataFrame, cell: list[str], x: Column, alpha: float = 0.95) -> DataFrame:
    """Running average with bars; rows must come in random order."""
    agg = stream.groupBy(*cell).agg(F.avg(x).alias("est"), F.stddev_samp(x).alias("__sd"), F.count(x).alias("n"))
    return agg.select(*cell, "est", (z_of(alpha) * F.col("__sd") / F.sqrt("n")).alias("half"), "n")


def windowed(stream: DataFrame, kind: str = "tumbling", late: str = "10 minutes") -> DataFrame:
    """Counts and sums by tumbling, sliding or session windows, with late rows dropped past the watermark."""
    marked = stream.withWatermark("ts", late)
    span = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "2 days", "1 day"), "session": F.session_window("ts", "6 hours")}[kind]
    keys = [span.alias("w")] + ([F.col("user_id")] if kind == "session" else [F.col("event_type")])
    return marked.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


def maintain_sample(stream: DataFrame, phi: list[str], k: int, rid: Column, step: Callable[[int, DataFrame], None] | None = None, mode: str = "xxhash64") -> DataFrame:
    """Keeps a stratified sample up to date, batch by batch: the sample of a union needs only the two samples.

    Each batch writes a new version beside the old one, so a batch that is run again gives the same result.
    """
    spark = stream.sparkSession
    folder, mark = scratch(spark, "maintained"), scratch(spark, "marks")
    state: dict[str, DataFrame] = {}

    def merge(batch: DataFrame, n: int) -> None:
        own = strata.stratified_sample(batch, phi, k, rid, mode=mode)
        both = own if "now" not in state else strata.merge_samples(state["now"], own, phi, k, mode=mode)
        both.write.mode("overwrite").parquet(f"{folder}/v{n}")
        state["now"] = spark.read.parquet(f"{folder}/v{n}")
        if step:
            step(n, state["now"])

    stream.writeStream.foreachBatch(merge).option("checkpointLocation", mark).trigger(availableNow=True).start().awaitTermination()
    return state["now"]
