"""Micro-batches of a public size, and plain windows, over the events table as a stream."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.aggregate import group_agg
from ..operators.layout import POS, REAL, SteadyTable, Trace, load, number_rows, place, shape_for
from ..operators.segscan import Scan, segscan_many, tag_runs
from ..operators.sorting import fixed_sort
from ..sources.io import cents


def shared_folder(named: str | None, master: str) -> str:
    """The folder that the cluster names for what executors share; a local one is taken only in local runs without it."""
    if not named and not master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return (named or f"file://{tempfile.gettempdir()}/steadyframe-checkpoints").rstrip("/")


def stream_folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark.conf.get('spark.checkpoint.dir', None), spark.sparkContext.master)}/stream-{uuid.uuid4().hex}"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    if spark.read.parquet(path).inputFiles()[0].rstrip("/").endswith("events.parquet"):
        return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return spark.readStream.schema(schema).parquet(path)


def run_out(stream: DataFrame, each, mode: str = "append") -> None:
    """Runs over what is there and stops."""
    spark = stream.sparkSession
    query = stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", f"{stream_folder(spark)}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()


def padded_batch(batch: DataFrame, cap: int, order: str) -> list[SteadyTable]:
    """Slices of a batch, each filled with dummies to ``cap`` slots in blocks that follow from ``cap``: rows beyond a slice go to the next one.

    What is seen of a batch is how many slices it has; an empty one has one of dummies.
    """
    spark = batch.sparkSession
    numbered, n = number_rows(batch.orderBy(order))
    blocks, rows = shape_for(spark, cap)
    slices = [numbered.where((F.col(POS) >= k) & (F.col(POS) < k + cap)).withColumn(POS, F.col(POS) - k) for k in range(0, max(n, 1), cap)]
    ends = [min(cap, n - k) for k in range(0, max(n, 1), cap)]
    return [replace(place(s.withColumn(REAL, F.lit(True)), end, blocks, rows, Trace(), source=False), n=cap) for s, end in zip(slices, ends, strict=True)]


def steady_totals(spark: SparkSession, sf_dir: str, cap: int = 1 << 16) -> DataFrame:
    """Counts and sums per user: each slice of a batch is grouped in padded form without a cut, partial results are then added up."""
    folder = stream_folder(spark)

    def each(batch: DataFrame, number: int) -> None:
        rows = batch.select("event_id", "user_id", cents("value").alias("c"))
        for k, part in enumerate(padded_batch(rows, cap, "event_id")):
            totals = group_agg(part, ["user_id"], {"n": ("count", None), "c": ("sum", "c")}, truncate=False).rows()
            # A batch that runs again after a failure replaces what it left.
            totals.write.mode("overwrite").parquet(f"{folder}/partial/batch={number}/slice={k}")

    run_out(event_stream(spark, sf_dir), each)
    return spark.read.parquet(f"{folder}/partial").groupBy("user_id").agg(F.sum("n").alias("n"), F.sum("c").alias("c"))


def windowed(spark: SparkSession, sf_dir: str, width: str, late: str = "30 days") -> DataFrame:
    """Counts per tumbling window and event type, with a watermark, in complete form at the end."""
    folder = stream_folder(spark)
    counts = event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late).groupBy(F.window("at", width), "event_type").agg(F.count("*").alias("n"))

    def each(batch: DataFrame, _: int) -> None:
        batch.select(F.col("window.start").alias("start"), "event_type", "n").write.mode("overwrite").parquet(f"{folder}/windows")

    run_out(counts, each, "complete")
    return spark.read.parquet(f"{folder}/windows")


def distinct_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct (user, type) by the stream's own state; the number of keys it holds is not hidden."""
    folder = stream_folder(spark)

    def each(batch: DataFrame, _: int) -> None:
        batch.write.mode("append").parquet(f"{folder}/pairs")

    run_out(event_stream(spark, sf_dir).select("user_id", "event_type").dropDuplicates(), each)
    return spark.read.parquet(f"{folder}/pairs")


def session_counts(spark: SparkSession, sf_dir: str, gap_seconds: int) -> DataFrame:
    """Rows per session of each user, in steady form: sort, tag where the gap is reached, full scan."""
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    t = load(spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", micros.alias("us")))
    ordered = tag_runs(fixed_sort(t, ["user_id", "us", "event_id"]), ["user_id"])
    # The time of the row before, as the difference of two scans of the same sums.
    last = segscan_many(ordered, [Scan("_before", "us", "prefix", "max")], "_tag")
    tagged = last.with_columns(_fresh=F.when((F.col("_tag") == 0) | (F.col("us") - F.col("_before") >= gap_seconds * 1_000_000), 0).otherwise(1))
    done = segscan_many(tagged, [Scan("n", None, "full", "count")], "_fresh")
    return done.rows().where("_fresh = 0").select("user_id", "n")
