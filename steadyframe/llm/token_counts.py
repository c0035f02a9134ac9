"""Token counts of documents in flat token files that have no index.

A file is an array of little-endian ids in which an end-of-document id closes each document.
Files are cut into blocks of equal size, each read and searched on its own
with one vector comparison; a block knows nothing of where its first document began.
A prefix scan over the blocks of a file (separators so far, place of the last one) then
gives each block its first document's number and start. The scan sees two numbers a block, never
the separators themselves, so one huge file is no heavy task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .binfiles import Part, fitting, read_range
from .shared import materialise, shared_root, tidy
from .tokens import default_vocabulary, encoder

#: First id past the default vocabulary: unlike its end-of-text id, which a text that spells the special string gets, no text has it.
END_ID = 50257


def _writer(folder: str, vocabulary: str, end_id: int, kind: str):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e, part, n = encoder(vocabulary), None, 0
        for b in batches:
            if not b.num_rows:
                continue
            part = part or Part(folder, TaskContext.get().partitionId(), "tokens")
            texts = b.column(1)
            for i in range(b.num_rows):
                ids = e.ids(texts[i].as_py())
                if (ids == end_id).any():
                    raise ValueError(f"a text holds the separator {end_id}")
                part.write(fitting(np.append(ids, np.uint32(end_id)), kind).tobytes())
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([part.uri] * b.num_rows), pa.array(np.arange(n, n + b.num_rows))], names=["doc_id", "file", "ordinal"]
            )
            n += b.num_rows
        if part:
            part.close()

    return write


def write_token_files(docs: DataFrame, folder: str, text: str = "text", doc_id: str = "doc_id", vocabulary: str | None = None, end_id: int = END_ID, dtype: str = "<u2") -> DataFrame:
    """Writes one flat file per task and returns doc_id, file, ordinal of each document.

    ``end_id`` must be an id that texts never have (one that has it is an error); an id that does not fit ``dtype`` is an error.
    Null and empty texts are documents of no ids; repeated rows are written each; null ids stay null; an
    empty table writes nothing.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    vocabulary = vocabulary or default_vocabulary()
    write = _writer(folder, vocabulary, end_id, dtype)
    return materialise(rows.mapInArrow(tidy(write, (vocabulary,)), "doc_id long, file string, ordinal long"), "manifest")


def _searcher(end_id: int, dtype: str):
    width = np.dtype(dtype).itemsize

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for file, block, at, size in zip(*(c.to_pylist() for c in b.columns), strict=True):
                ids = np.frombuffer(read_range(file, at, size), dtype=dtype)
                ends = np.flatnonzero(ids == end_id) + at // width
                yield pa.RecordBatch.from_arrays(
                    [pa.array([file]), pa.array([block], pa.int64()), pa.array([at // width + len(ids)], pa.int64()), pa.ListArray.from_arrays(pa.array([0, len(ends)], pa.int32()), pa.array(ends, pa.int64()))],
                    names=["file", "block", "stop", "ends"],
                )

    return search


def scan_token_files(spark: SparkSession, files: DataFrame, end_id: int = END_ID, dtype: str = "<u2", block_bytes: int = 8 << 20) -> DataFrame:
    """file, ordinal, start, n_tokens, ended of every document of ``files`` (file, bytes).

    n_tokens leaves the separator out. Ids after the last separator are a document with ended = false;
    an empty file has none. A byte too many at the end of a file is an error.
    """
    width = np.dtype(dtype).itemsize
    if block_bytes % width:
        raise ValueError("a block must hold whole ids")
    bad = files.where(F.col("bytes") % width != 0).limit(1).count()
    if bad:
        raise ValueError("a token file does not hold whole ids")
    blocks = files.where("bytes > 0").select("file", "bytes", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("bytes") - 1) / block_bytes))).alias("block"))
    blocks = blocks.select("file", "block", (F.col("block") * block_bytes).alias("at"), F.least(F.lit(block_bytes).cast("long"), F.col("bytes") - F.col("block") * block_bytes).alias("size"))
    found = materialise(blocks.repartition(F.col("file"), F.col("block")).mapInArrow(tidy(_searcher(end_id, dtype)), "file string, block long, stop long, ends array<long>"), "ends")
    order = Window.partitionBy("file").orderBy("block")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    heads = found.select("file", "block", F.size("ends").cast("long").alias("n"), F.try_element_at("ends", F.lit(-1)).alias("end")).select(
        "file", "block",
        F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ordinal"), F.coalesce(F.max("end").over(before) + 1, F.lit(0)).alias("start"),
        F.lead("block").over(order).isNull().alias("final"),
    )
    stitched = found.hint("merge").join(heads, ["file", "block"])
    open_end = F.coalesce(F.try_element_at("ends", F.lit(-1)) + 1, F.col("start")) < F.col("stop")
    closed = F.when(F.col("final") & open_end, F.concat("ends", F.array("stop"))).otherwise(F.col("ends"))
    each = stitched.select("file", "ordinal", "start", "ends", F.posexplode(closed).alias("k", "end"))
    begin = F.coalesce(F.get("ends", F.col("k") - 1) + 1, F.col("start"))
    return each.select("file", (F.col("ordinal") + F.col("k")).alias("ordinal"), begin.alias("start"), (F.col("end") - begin).alias("n_tokens"), (F.col("k") < F.size("ends")).alias("ended"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes ``documents`` as flat token files, scans these, and returns each document's count."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = f"{shared_root(spark)}/tokens"
    manifest = write_token_files(docs, folder)
    listed = spark.read.format("binaryFile").load(folder) if manifest.limit(1).count() else spark.createDataFrame([], "path string, length long")
    sizes = listed.select(F.regexp_extract("path", r"[^/]+$", 0).alias("name"), F.col("length").alias("bytes"))
    files = manifest.select("file").distinct().withColumn("name", F.regexp_extract("file", r"[^/]+$", 0)).join(sizes, "name").select("file", "bytes")
    counts = scan_token_files(spark, files)
    # The manifest compresses so well that its size on disk would pass for small: no broadcast.
    return manifest.hint("merge").join(counts, ["file", "ordinal"]).select("doc_id", F.regexp_extract("file", r"tokens-\d+", 0).alias("file"), "ordinal", "start", "n_tokens", "ended")
