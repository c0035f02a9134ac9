"""Filters: by compaction, by shuffle, and without a cut."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.padding import published_size
from .compaction import MARK, compact
from .layout import POS, REAL, SteadyTable, number_rows, place, resize, rows_for
from .segscan import collect_nodes
from .shuffling import apply_permutation, blind_shuffle


def keep_size(t: SteadyTable, pred: Column) -> SteadyTable:
    """Rows that fail become dummies: nothing is published and nothing moves."""
    return replace(t, df=t.df.withColumn(REAL, F.col(REAL) & F.coalesce(pred, F.lit(False)))).publish("filter", t.n)


def cut_to(t: SteadyTable, count: int, pad: str | tuple[str, int], what: str) -> SteadyTable:
    """The first rows, as many as published for ``count``."""
    size = min(published_size(count, pad, t.n), max(t.n, count))
    rows = rows_for(size, t.blocks)
    return resize(t, size, min(rows, t.block_rows)).publish(what, size)


def select_rows(
    t: SteadyTable, pred: Column, method: str = "compact", truncate: bool = True, pad: str | tuple[str, int] = "exact", seed: int | None = None,
    permutation: DataFrame | None = None, level: str = "G1",
) -> SteadyTable:
    """Rows for which ``pred`` holds (null does not), in input order, or in random order for method 'shuffle'.

    compact: one compaction. sort: the older practice. shuffle: permute blindly, then scan and keep openly, which the random
    order makes harmless (its seed is secret unless given); a stored permutation does the shuffling offline. With a cut the number of matches is published under ``pad``.
    """
    if not truncate:
        return keep_size(t, pred)
    if method == "shuffle":
        if level == "G2":
            raise ValueError("no G2 form of the filter by shuffle")
        mixed = apply_permutation(t, permutation) if permutation is not None else blind_shuffle(t, seed)
        marked = mixed.df.withColumn(MARK, F.col(REAL) & F.coalesce(pred, F.lit(False)))
        kept, n = number_rows(marked.where(MARK).drop(MARK, POS))
        rows = rows_for(n, t.blocks)
        return place(kept, n, t.blocks, rows, t.trace, t.published, source=False).publish("filter", n)
    marked = replace(t, df=t.df.withColumn("_hit", F.col(REAL) & F.coalesce(pred, F.lit(False))))
    front, n = compact(marked, F.col("_hit"), method="sort" if method == "sort" else "network", level=level)
    out = replace(front, df=front.df.withColumn(REAL, F.col(REAL) & F.coalesce(F.col("_hit"), F.lit(False))).drop("_hit"))
    return cut_to(replace(out, n=t.n), n, pad, "filter")


def real_count(t: SteadyTable) -> int:
    """How many rows are no dummies: a secret, for tests and the trusted driver."""
    return sum(collect_nodes(t, lambda x: int(np.asarray(x.column(REAL).to_numpy(zero_copy_only=False)).sum()), [REAL]))
