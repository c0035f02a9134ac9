"""Packed token output: best-fit decreasing, written as binary id matrices.

Each task packs runs of documents as it reads them, so no text or token is shuffled. A
segment tree over free capacities finds the tightest open sequence. A document longer than a
sequence is split without loss into full sequences and one remainder. Per task three
files are written: ``ids`` (rows of ``width`` ids, padded), ``cuts`` (cumulative segment lengths,
one array of int32 per sequence after its own length) and ``resets`` (a bit per position, set where
positions restart at 0). The returned index says where each piece lies; it is committed by Spark, so
files of failed attempts are in no index.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .binfiles import Part, fitting, read_range
from .binpack import best_fit_decreasing, offsets_in_bins
from .shared import materialise, shared_root, tidy
from .tokens import default_vocabulary, encoder

INDEX = "doc_id long, start long, length long, doc_tokens long, sequence long, offset long, ids_file string, cuts_file string, resets_file string, cuts_at long"


def _packer(folder: str, vocabulary: str, end_id: int, pad_id: int, width: int, run_tokens: int, dtype: str):
    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e, parts, rows, cuts_at = encoder(vocabulary), None, 0, 0
        pieces: list[tuple] = []
        held = 0

        def flush() -> pa.RecordBatch:
            nonlocal parts, rows, cuts_at
            if parts is None:
                task = TaskContext.get().partitionId()
                parts = [Part(folder, task, k) for k in ("ids", "cuts", "resets")]
            sizes = np.array([len(p[3]) for p in pieces])
            bins = best_fit_decreasing(sizes, width)
            at = offsets_in_bins(bins, sizes)
            n = int(bins.max()) + 1
            matrix = np.full((n, width), pad_id, dtype=dtype)
            marks = np.zeros((n, -(-width // 8) * 8), dtype=bool)
            order = np.lexsort((at, bins))
            for i in order.tolist():
                matrix[bins[i], at[i] : at[i] + sizes[i]] = pieces[i][3]
                marks[bins[i], at[i]] = True
            begin = np.searchsorted(bins[order], np.arange(n + 1))
            place = np.zeros(n, dtype=np.int64)
            for s in range(n):
                ends = np.cumsum(sizes[order[begin[s] : begin[s + 1]]])
                place[s] = cuts_at
                row = np.concatenate([[len(ends) + 1, 0], ends]).astype("<i4")
                parts[1].write(row.tobytes())
                cuts_at += row.nbytes
            parts[0].write(matrix.tobytes())
            parts[2].write(np.packbits(marks, axis=1).tobytes())
            long = lambda x: pa.array(x, pa.int64())
            out = [
                long([p[0] for p in pieces]), long([p[1] for p in pieces]), long(sizes), long([p[2] for p in pieces]), long(bins + rows), long(at),
                *(pa.array([p.uri] * len(pieces)) for p in parts), long(place[bins]),
            ]
            rows += n
            return pa.RecordBatch.from_arrays(out, names=[x.split()[0] for x in INDEX.split(", ")])

        for b in batches:
            ids_of, texts = b.column(0).to_pylist(), b.column(1)
            for i, doc in enumerate(ids_of):
                ids = fitting(np.append(e.ids(texts[i].as_py()), np.uint32(end_id)), dtype)
                pieces.extend((doc, at, len(ids), ids[at : at + width]) for at in range(0, len(ids), width))
                held += len(ids)
                if held >= run_tokens:
                    yield flush()
                    pieces, held = [], 0
        if pieces:
            yield flush()
        for p in parts or ():
            p.close()

    return pack


def write_packed(
    docs: DataFrame, folder: str, text: str = "text", doc_id: str = "doc_id", vocabulary: str | None = None, end_id: int = 50256, pad_id: int = 50256,
    width: int = 2048, run_tokens: int = 4 << 20, dtype: str = "<u2",
) -> DataFrame:
    """Writes the files and returns the index, one row per piece.

    Null and empty texts hold the end id alone; repeated rows are written each; null ids stay null; an
    empty table writes nothing. Other columns play no part. An id that does not fit ``dtype`` is an error.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    vocabulary = vocabulary or default_vocabulary()
    pack = _packer(folder, vocabulary, end_id, pad_id, width, run_tokens, dtype)
    return materialise(rows.mapInArrow(tidy(pack, (vocabulary,)), INDEX), "index")


def _reader(width: int, dtype: str, rows_at_once: int = 256):
    one = width * np.dtype(dtype).itemsize
    bits = -(-width // 8)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, base, ids, marks = None, -1, None, None
        cuts_name, cuts_from, cuts = None, 0, b""

        def ends_of(file: str, at: int) -> np.ndarray:
            """The cumulative lengths of the sequence whose row lies at ``at``."""
            nonlocal cuts_name, cuts_from, cuts
            need = 4 * (width + 2)
            if file != cuts_name or not cuts_from <= at < cuts_from + len(cuts) - need:
                cuts_name, cuts_from, cuts = file, at, read_range(file, at, max(1 << 20, 2 * need))
            n = int(np.frombuffer(cuts, "<i4", 1, at - cuts_from)[0])
            return np.frombuffer(cuts, "<i4", n, at - cuts_from + 4)

        for b in batches:
            out = []
            for doc, start, length, total, seq, at, file, cuts_file, resets, cuts_at in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if file != name or not base <= seq < base + rows_at_once:
                    name, base = file, seq - seq % rows_at_once
                    ids = np.frombuffer(read_range(file, base * one, rows_at_once * one), dtype=dtype).reshape(-1, width)
                    marks = np.unpackbits(np.frombuffer(read_range(resets, base * bits, rows_at_once * bits), dtype=np.uint8)).reshape(-1, bits * 8)
                piece = ids[seq - base, at : at + length]
                spans = marks[seq - base, at : at + length]
                ends = ends_of(cuts_file, cuts_at)
                k = int(np.searchsorted(ends, at))
                segment = ends[k : k + 2].tolist() == [at, at + length]
                out.append((doc, start, length, zlib.crc32(piece.astype("<u4").tobytes()), total, file, seq, at, bool(spans[0]) and int(spans.sum()) == 1, segment))
            cols = list(zip(*out, strict=True)) if out else [[]] * 10
            kinds = [pa.int64()] * 5 + [pa.string(), pa.int64(), pa.int64(), pa.bool_(), pa.bool_()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in READ.split(", ")])

    return read


READ = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, file string, sequence long, offset long, reset boolean, segment boolean"


def read_packed(index: DataFrame, width: int = 2048, dtype: str = "<u2") -> DataFrame:
    """Each piece as the files have it: the checksum of its ids, whether positions restart at its head alone, and whether it is a segment of the cumulative lengths."""
    ordered = index.repartition("ids_file").sortWithinPartitions("ids_file", "sequence", "offset")
    return ordered.mapInArrow(tidy(_reader(width, dtype)), READ)


def op9_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes all ``documents`` packed, then reads every piece back from the files."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    index = write_packed(docs, f"{shared_root(spark)}/packed")
    found = read_packed(index)
    task = F.regexp_extract("file", r"ids-(\d+)-", 1).cast("long")
    return found.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (task * (1 << 32) + F.col("sequence")).alias("sequence_id"), "offset", "reset", "segment")
