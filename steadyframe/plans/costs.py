"""Closed forms of work, plan shapes, and what each operator publishes."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.nets import pow2
from ..operators.layout import HOP_TASKS, shape
from ..operators.sorting import column_count, sort_exchanges


def bitonic_comparators(n: int) -> int:
    k = (n - 1).bit_length()
    return n * k * (k + 1) // 4


def network_counts(n: int) -> dict[str, int]:
    """Comparators and swaps for n a power of two."""
    k = (n - 1).bit_length()
    return {"bitonic": bitonic_comparators(n), "compaction": n * k // 2, "spread": n * k // 2, "tree_visits": 2 * (n - 1)}


def operator_counts(operator: str, n: int, d: int = 0) -> int:
    """Comparators and swaps of a whole operator over n rows, d rows out."""
    n, d = pow2(n), pow2(max(d, 1))
    sort, move, scan = bitonic_comparators(n), n * (n - 1).bit_length() // 2, 2 * (n - 1)
    if operator == "join_many":
        return sort + bitonic_comparators(d) + 2 * move + 2 * (d * (d - 1).bit_length() // 2) + 2 * scan + 3 * 2 * (d - 1)
    return {
        "join_fk": sort + move + scan, "filter": move, "group": sort + move + scan, "ss_filter": sort, "ss_group": 2 * sort + n, "ss_fk_join": 2 * sort + n,
        "sx_join": 2 * sort + 3 * bitonic_comparators(d) + 2 * (d * (d - 1).bit_length() // 2),
    }[operator]


def cost_model(operator: str, n: int, p: int = 1, c: int = 4) -> float:
    """Asymptotic time, without constants, with p units; c is the bucket size of the index structure."""
    log = math.log2(max(n, 2))
    sort, loglog = n * log * log / p, math.log2(max(log, 2))
    return {
        "join_many": sort, "sx_join": sort + n * log, "join_fk": sort, "ss_fk_join": sort + n, "filter": n * log / p, "ss_filter": sort, "group": sort, "ss_group": sort + n,
        "oi_join": n * c * log * log * loglog, "oi_fk_join": n * c * log * log * loglog, "oi_filter": n * c * log * log * loglog, "segscan": n / p, "spread": n * log / p, "compact": n * log / p,
        "all_pairs": float(n) * n, "hybrid_join": float(n) * n, "hybrid_group": n * log * log, "broker_join": float(n) * n * log**3,
    }[operator]


#: Milliseconds of one access to the index structure: improved and earlier form.
INDEX_ACCESS_MS = {"improved": 47, "earlier": 767}

def plan_counts(steps: list[tuple]) -> tuple[int, int, int, int, int]:
    """Sorts, compactions, expansions, passes of tree scans and of sequential scans that a recorded run made."""
    seen = [s[0] if s[0] != "scans" else f"scans {s[1]}" for s in steps]
    return tuple(seen.count(x) for x in ("sort", "compaction", "expansion", "scans tree", "scans linear"))


def network_counts_frame(sizes: DataFrame) -> DataFrame:
    """Comparators and swaps for each length n of ``sizes``, a power of two of exponent k."""
    n, k = F.col("n"), F.col("k")
    return sizes.select(
        "n", F.floor(n * k * (k + 1) / 4).cast("long").alias("bitonic"), F.floor(n * k / 2).cast("long").alias("compaction"),
        F.floor(n * k / 2).cast("long").alias("spread"), (2 * (n - 1)).cast("long").alias("tree_visits"),
    )


COST_ROWS = [
    "join_many", "sx_join", "join_fk", "ss_fk_join", "filter", "ss_filter", "group", "ss_group", "oi_join", "oi_fk_join", "oi_filter", "hybrid_join", "hybrid_group", "broker_join", "all_pairs",
]


def cost_frame(sizes: DataFrame, p: int = 32) -> DataFrame:
    """The model's cost of every operator at each length n of ``sizes``, of which there are as many as powers of two."""
    lengths = [r["n"] for r in sizes.select("n").collect()]
    return sizes.sparkSession.createDataFrame([(o, n, p, float(round(cost_model(o, n, p), 3))) for o in COST_ROWS for n in lengths], "operator string, n long, p long, cost double")


def explain_scale(rows: int, row_bytes: int, parallelism: int = 1 << 12) -> dict:
    """Blocks, rows of each, and full-data exchanges of every operator, for a table of this size: a dry run of what ``layout.shape`` decides."""
    blocks, block_rows = shape(rows, parallelism)
    hops = 2 if blocks > HOP_TASKS else 1
    sort = sort_exchanges(blocks, block_rows)
    return {
        "blocks": blocks, "block_rows": block_rows, "task_bytes": block_rows * row_bytes, "padding": blocks * block_rows / max(rows, 1), "sort_columns": column_count(blocks, block_rows),
        "exchanges": {k: v * hops for k, v in {"sort": sort, "compact": 2, "spread": 2, "filter": 2, "filter_keep_size": 0, "group": sort + 2, "join_fk": 1 + sort + 2, "join_many": 1 + sort + 4 + 4 + sort + 1}.items()},
        "cells_of_a_task": 1 << ((blocks - 1).bit_length() + 1) // 2 if hops > 1 else blocks,
    }
