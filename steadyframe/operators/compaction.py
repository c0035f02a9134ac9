"""Stable compaction: marked rows to the front (or from an offset on), in order.

In a network each level links slots of equal offset once spans exceed a block, so inner levels run in blocks, all outer levels in
one stripe layout: two exchanges whatever the number of blocks. What the levels need is a count of marks per block.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions.nets import compact_levels, schedule_hash, stripe_level
from ..functions.words import pack_columns, unpack_columns
from .layout import POS, REAL, SteadyTable, keep, map_blocks, place, through_stripes, to_blocks, with_index
from .segscan import collect_nodes

MARK = "_mark"


def _marks(table: pa.Table) -> np.ndarray:
    return table.column(MARK).fill_null(False).to_numpy(zero_copy_only=False).astype(bool)


def moved(table: pa.Table, index: np.ndarray, run, level: str) -> pa.Table:
    """Rows after ``run`` (a network over arrays): by a moved index, or at G2 with every column, packed in words, through the network."""
    if level != "G2":
        return with_index(table, run([index])[0])
    names = [c for c in table.column_names if c != POS]
    return unpack_columns(table, names, run(list(pack_columns(table, names))))


def compact(t: SteadyTable, mark: Column, offset: int = 0, method: str = "network", side: str = "front", level: str = "G1") -> tuple[SteadyTable, int]:
    """The rows with marked ones first (``side='front'``) or last ('back'), and how many there are; all rows are kept.

    Marked rows keep their order and begin at slot ``offset`` of the padded length, wrapping. Dummies are never marked. Methods: network; sort
    (marked first, then place: the older practice); native (plain filter and renumbering, G0, unmarked rows dropped).
    """
    marked = replace(t, df=t.df.withColumn(MARK, F.coalesce(mark, F.lit(False)) & F.col(REAL)))
    if side == "back":
        marked = replace(t, df=t.df.withColumn(MARK, ~F.coalesce(mark, F.lit(False)) & F.col(REAL)))
    if method == "native":
        return _native(marked)
    if method == "sort":
        from .sorting import fixed_sort

        count = sum(collect_nodes(marked, lambda x: int(_marks(x).sum()), [MARK]))
        first = marked.with_columns(_first=F.when(F.col(MARK), 0).otherwise(1), _was=F.col(POS))
        out = fixed_sort(first, ["_first", "_was"], level=level)
        return replace(out, df=out.df.drop("_first", "_was", MARK), n=t.size, sorted_by=()), count
    counts = collect_nodes(marked, lambda x: int(_marks(x).sum()), [MARK])
    before = np.concatenate([[0], np.cumsum(counts)])
    rows, blocks = t.block_rows, t.blocks
    t.trace.note("compaction", schedule_hash("compact", t.size) if t.size <= 1 << 16 else t.size)

    def inner(x: pa.Table) -> pa.Table:
        block = int(x.column(POS)[0].as_py()) // rows
        mark_here = _marks(x)
        z0 = int(offset + before[block])
        return moved(x, np.arange(rows), lambda cols: compact_levels(cols, mark_here, z0), level)

    df = map_blocks(marked.df, inner, marked.df.schema)
    if blocks > 1:

        def outer(x: pa.Table, first: int) -> pa.Table:
            def run(cols):
                step = 1
                while step < blocks:
                    cols = stripe_level(cols, before, blocks, step, rows, first, offset)
                    step *= 2
                return cols

            return moved(x, np.arange(x.num_rows), run, level)

        df = through_stripes(replace(marked, df=df), outer, "to_stripes")
        out = to_blocks(replace(marked, df=df))
    else:
        out = replace(marked, df=keep(df))
    # Unmarked rows may lie anywhere behind, so all slots count as rows.
    return replace(out, df=out.df.drop(MARK), n=t.size, sorted_by=()), int(before[-1])


def _native(t: SteadyTable) -> tuple[SteadyTable, int]:
    from .layout import number_rows

    numbered, n = number_rows(t.df.where(F.col(MARK)).drop(POS, MARK))
    return replace(place(numbered, n, t.blocks, t.block_rows, t.trace, t.published), sorted_by=t.sorted_by), n
