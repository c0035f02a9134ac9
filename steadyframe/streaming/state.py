"""Plain (G0) streams with state: sliding windows, dedup and joins within a watermark, running totals. How many keys a state holds is not hidden."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.io import cents
from .batches import event_stream, run_out, stream_folder


def _timed(spark: SparkSession, sf_dir: str, late: str) -> DataFrame:
    return event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)


def _written(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that the stream gives, batch by batch, with the number of the batch."""
    spark, schema = stream.sparkSession, T.StructType([*stream.schema.fields, T.StructField("batch", T.LongType())])
    folder = f"{stream_folder(spark)}/rows"
    # A stream without rows has no batch, and its folder is there all the same.
    spark.createDataFrame([], stream.schema).write.parquet(f"{folder}/batch=-1")

    def each(batch: DataFrame, number: int) -> None:
        # A batch that runs again after a failure replaces what it left.
        batch.write.mode("overwrite").parquet(f"{folder}/batch={number}")

    run_out(stream, each, mode)
    return spark.read.schema(schema).parquet(folder)


def sliding(spark: SparkSession, sf_dir: str, width: str, step: str, late: str = "30 days") -> DataFrame:
    """Counts per window of ``width`` that begins each ``step``, and event type; the last state of each window."""
    counts = _timed(spark, sf_dir, late).groupBy(F.window("at", width, step), "event_type").agg(F.count("*").alias("n"))
    seen = _written(counts.select(F.col("window.start").alias("start"), "event_type", "n"), "update")
    return seen.groupBy("start", "event_type").agg(F.max("n").alias("n"))


def distinct_within(spark: SparkSession, sf_dir: str, late: str = "40 days") -> DataFrame:
    """The first row of each (user, type) within the watermark; a key leaves the state when the watermark has passed it."""
    return _written(_timed(spark, sf_dir, late).dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")).drop("batch")


def interval_join(spark: SparkSession, sf_dir: str, first: str, then: str, within: str, late: str = "30 days") -> DataFrame:
    """Pairs of a user's event of one type and one of another type at most ``within`` later, two streams joined; (first_id, then_id)."""
    a = _timed(spark, sf_dir, late).where(F.col("event_type") == first).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("u1"), F.col("at").alias("at1"))
    b = _timed(spark, sf_dir, late).where(F.col("event_type") == then).select(F.col("event_id").alias("then_id"), F.col("user_id").alias("u2"), F.col("at").alias("at2"))
    near = (F.col("u1") == F.col("u2")) & (F.col("at2") >= F.col("at1")) & (F.col("at2") <= F.col("at1") + F.expr(f"INTERVAL {within}"))
    return _written(a.join(b, near).select("first_id", "then_id")).drop("batch")


def running_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows and sum of each user, kept as state of the key and given out at each change; the last one of each user."""

    def add_up(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, c = state.get if state.exists else (0, 0)
        for p in parts:
            n, c = n + len(p), c + int(p["c"].sum())
        state.update((n, c))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "c": [c]})

    rows = event_stream(spark, sf_dir).select("user_id", cents("value").alias("c"))
    totals = rows.groupBy("user_id").applyInPandasWithState(add_up, "user_id long, n long, c long", "n long, c long", "update", "NoTimeout")
    return _written(totals, "update").groupBy("user_id").agg(F.max("n").alias("n"), F.max_by("c", "batch").alias("c"))
