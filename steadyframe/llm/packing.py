"""Packing: first-fit decreasing with a tournament tree, in randomised groups of documents.

Texts are tokenised where they are read and only piece descriptions are shuffled. A
document of more tokens than a sequence holds gives full pieces, each a sequence of
its own, and one remainder. Each row joins a group by a hash of its place in the scan, not of
its id, so groups are of like size whatever the ids are; in a group remainders are
packed by size.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .binpack import first_fit_decreasing, offsets_in_bins
from .bytewords import mix
from .shared import tidy
from .tokens import default_vocabulary, encoder

PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
PACKED = f"{PIECE}, sequence_id long, offset long"


def _cutter(vocabulary: str, end_id: int, width: int, groups: int, seed: int):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(vocabulary)
        serial = TaskContext.get().partitionId() << 40
        for b in batches:
            out: list[tuple] = []
            ids_of, texts = b.column(0).to_pylist(), b.column(1)
            group = (mix(np.arange(serial, serial + len(ids_of), dtype=np.uint64) ^ np.uint64(seed)) % np.uint64(groups)).astype(np.int64).tolist()
            for i, doc in enumerate(ids_of):
                ids = np.append(e.ids(texts[i].as_py()), np.uint32(end_id)).astype("<u4")
                n = len(ids)
                for at in range(0, n, width):
                    piece = ids[at : at + width]
                    out.append((group[i], doc, at, len(piece), zlib.crc32(piece.tobytes()), n))
            serial += len(ids_of)
            cols = list(zip(*out, strict=True)) if out else [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["grp", "doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return cut


def _pack(width: int):
    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "doc_id", "start", "ids_crc32"], ascending=[False, True, True, True], kind="stable", ignore_index=True)
        sizes = pdf["length"].to_numpy()
        full = int((sizes == width).sum())
        bins = np.concatenate([np.arange(full), full + first_fit_decreasing(sizes[full:], width)])
        pdf["sequence_id"] = pdf["grp"] * (1 << 32) + bins
        pdf["offset"] = offsets_in_bins(bins, sizes)
        return pdf.drop(columns="grp")

    return pack


def pack_documents(
    docs: DataFrame, text: str = "text", doc_id: str = "doc_id", vocabulary: str | None = None, end_id: int = 1,
    width: int = 2048, group_docs: int = 8192, seed: int = 17,
) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    A null or empty text has the end id alone. Repeated rows are packed each. Null ids stay null.
    Pieces of a sequence lie one after another from offset 0. An empty table gives no rows.
    """
    vocabulary = vocabulary or default_vocabulary()
    groups = max(1, -(-docs.count() // group_docs))
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    pieces = rows.mapInArrow(tidy(_cutter(vocabulary, end_id, width, groups, seed), (vocabulary,)), f"grp long, {PIECE}")
    return pieces.groupBy("grp").applyInPandas(_pack(width), PACKED)


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
