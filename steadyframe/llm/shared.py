"""Folders that all executors share, and tables written there to cut lineage."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def shared_root(spark: SparkSession) -> str:
    """A fresh folder below ``spark.checkpoint.dir``.

    The session's setting is used as it is; only where it is unset (local runs,
    tests) a folder of this machine takes its place.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = found.get() if found.isDefined() else None
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        root = "file://" + os.path.join(tempfile.gettempdir(), "steadyframe-checkpoints")
    return f"{root.rstrip('/')}/sf-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and returns a scan of it."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{name}"
    writer = df.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def extended(df: DataFrame, drop_last: int, ddl: str) -> StructType:
    """Schema of ``df`` without its last columns and with those of ``ddl``; names may hold anything."""
    return StructType([*df.schema.fields[: len(df.schema.fields) - drop_last], *StructType.fromDDL(ddl).fields])


#: The parameter's number in the C library.
_MMAP_THRESHOLD = -3


def _libc():
    """The C library where it has these calls, else none: then nothing is given back."""
    try:
        found = ctypes.CDLL("libc.so.6")
        return found if found.mallopt and found.malloc_trim else None
    except (OSError, AttributeError):
        return None


#: What functions keep in a worker from task to task, by name.
KEPT: dict[str, object] = {}


def tidy(function: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], keeps: tuple[str, ...] = ()) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The function for mapInArrow, in a worker that gives memory back to the system at the end of each task: workers live on.

    What other functions keep goes when it begins; ``keeps`` names what is its own.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name in [k for k in KEPT if k not in keeps]:
            del KEPT[name]
        pa.set_memory_pool(pa.system_memory_pool())
        libc = _libc()
        if libc:
            # Arrays beyond 2 MB are mapped, and so unmapped as soon as they are freed: left alone, the limit grows to 32 MB.
            libc.mallopt(_MMAP_THRESHOLD, 2 << 20)
        try:
            yield from function(batches)
        finally:
            gc.collect()
            if libc:
                libc.malloc_trim(0)

    return run


def whole_rows(df: DataFrame) -> DataFrame:
    """Each row as one struct ``__sf_doc``: what goes through a function for mapInArrow and comes back with all its columns."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("__sf_doc"))


def with_text(batch: pa.RecordBatch, text: str | None) -> pa.RecordBatch:
    """The batch with the field ``text`` of its struct as last column, without a copy; as it is without such a name."""
    if text is None:
        return batch
    doc = batch.column(0)
    return pa.RecordBatch.from_arrays([*batch.columns, pc.struct_field(doc, [doc.type.get_field_index(text)]).cast(pa.string())], names=[*batch.schema.names, "__sf_text"])


def tasks_for(spark: SparkSession, rows: int, rows_per_task: int, least: int = 1) -> int:
    """Number of partitions so that each holds about ``rows_per_task`` rows."""
    return max(least, -(-int(rows) // int(rows_per_task)))


#: A key of at least this many rows, and of at least the second's share of all rows, is hot; so at most that many keys are.
HOT_ROWS, HOT_KEYS, HOT_PARTS = 10_000, 100_000, 64


def hot_keys(sized: DataFrame, key: str, size: str, rows: int) -> DataFrame:
    """The hot keys of a table of ``rows`` rows, from their sizes: few by the definition, so that they can go to all tasks."""
    return sized.where(F.col(size) >= max(HOT_ROWS, rows // HOT_KEYS)).select(F.col(key).alias("__sf_hot"))


def join_hot(rows: DataFrame, known: DataFrame, key: str, hot: DataFrame, how: str = "inner", by: tuple[str, ...] = ()) -> DataFrame:
    """``rows`` joined with ``known`` (one row per key) on ``key``; rows of hot keys are dealt to ``HOT_PARTS`` parts by a hash of the columns ``by``.

    ``known`` is copied to each part for hot keys alone.
    """
    if not hot.limit(1).count():
        return rows.join(known, key, how)
    sent = F.broadcast(hot.distinct())
    is_hot = lambda d: d.join(sent, d[key] == sent["__sf_hot"], "left")
    part = F.when(F.col("__sf_hot").isNotNull(), F.pmod(F.xxhash64(*by), F.lit(HOT_PARTS)).cast("int")).otherwise(0)
    last = F.when(F.col("__sf_hot").isNotNull(), HOT_PARTS - 1).otherwise(0)
    dealt = is_hot(rows).withColumn("__sf_part", part).drop("__sf_hot")
    copies = is_hot(known).withColumn("__sf_part", F.explode(F.sequence(F.lit(0), last))).drop("__sf_hot")
    return dealt.join(copies, [key, "__sf_part"], how).drop("__sf_part")
