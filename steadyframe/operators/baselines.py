"""The designs that the operators are measured against; each gives the rows of its counterpart."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .expansion import fill_down, spread
from .filters import select_rows
from .join import _total, with_slot, zip_blocks
from .layout import POS, REAL, SteadyTable, added, keep, map_blocks, place, rows_for, stack
from .segscan import LINEAR_ROWS, Scan, collect_nodes, duplicate, linear_scan, tag_runs
from .sorting import fixed_sort


def in_one_task(t: SteadyTable, step: Callable[[SteadyTable], SteadyTable]) -> SteadyTable:
    """A sequential step: all rows in one task, then back into blocks. Beyond a row limit the step goes from block to block itself."""
    if t.size > LINEAR_ROWS:
        t.trace.note("linear", t.size)
        return step(t)
    t.trace.note("linear", t.size)
    one = replace(t, blocks=1, block_rows=t.size, df=keep(map_blocks(t.df.repartitionById(1, F.lit(0)), lambda x: x, t.df.schema)))
    done = step(one)
    back = done.df.repartitionById(t.blocks, F.floor(F.col(POS) / t.block_rows).cast("int"))
    return replace(done, blocks=t.blocks, block_rows=t.block_rows, df=keep(map_blocks(back, lambda x: x, back.schema)))


def _note_moves(t: SteadyTable, was: str) -> None:
    """What branching moves show: how many rows changed their place."""

    def count(x) -> int:
        return int((x.column(POS).to_numpy() != x.column(was).fill_null(-1).to_numpy()).sum())

    t.trace.note("moves", tuple(collect_nodes(t, count)))


def _sorted(t: SteadyTable, keys: list[str], moves: str, sort: str | None) -> SteadyTable:
    if moves != "branching":
        return fixed_sort(t, keys, sort)
    out = fixed_sort(replace(t, df=added(t.df, "_was", T.LongType(), lambda b: b.column(POS))), keys, sort)
    _note_moves(out, "_was")
    return out.select(*t.columns)


def sx_join(t0: SteadyTable, t1: SteadyTable, on: list[str] | str, moves: str = "branching", sort: str | None = None) -> SteadyTable:
    """Sort-and-expand many-to-many join: five sorts, sequential scans, sequential distribution.

    ``moves='masked'`` is the safe form; branching moves show in the trace how many rows moved.
    """
    on = [on] if isinstance(on, str) else list(on)
    left, right = [c for c in t0.columns if c not in on], [c for c in t1.columns if c not in on]
    both = tag_runs(_sorted(stack(t0, t1), [*on, "_tid"], moves, sort), on)
    null = F.lit(False)
    for c in on:
        null = null | F.col(c).isNull()
    both = both.with_columns(_is0=(F.col(REAL) & ~null & (F.col("_tid") == 0)).cast("long"), _is1=(F.col(REAL) & ~null & (F.col("_tid") == 1)).cast("long"))
    both = linear_scan(both, [Scan("_m0", "_is0", "full"), Scan("_m1", "_is1", "full")], "_tag")
    apart = _sorted(both, ["_tid"], moves, sort)

    def side(tid: int, n: int, columns: list[str], first: int) -> SteadyTable:
        rows = rows_for(n, apart.blocks)
        mine = apart.df.where((F.col(POS) >= first) & (F.col(POS) < first + n)).withColumn(POS, F.col(POS) - first)
        return place(mine.select(POS, REAL, *on, *columns, "_m0", "_m1"), n, apart.blocks, rows, apart.trace, apart.published)

    l_side, r_side = side(0, t0.n, left, 0), side(1, t1.n, right, t0.n)
    total = _total(l_side.with_columns(_w=F.coalesce("_m1", F.lit(0))), "_w")
    l_rows = fill_down(spread(l_side, "_m1", total, method="strides"), until=total)
    r_rows = fill_down(spread(r_side, "_m0", total, method="strides"), until=total)
    r_rows = tag_runs(r_rows, on)
    one = replace(r_rows, df=added(r_rows.df, "_one", T.LongType(), lambda b: pa.array(np.ones(b.num_rows, dtype=np.int64))))
    indexed = linear_scan(one, [Scan("_p", "_one")], "_tag")
    copy = lambda x: x.column("_p").to_numpy()
    placed = with_slot(indexed, right, lambda x: (copy(x), x.column(POS).to_numpy() - copy(x)))
    aligned = _sorted(placed, ["_slot"], moves, sort)
    out = zip_blocks(l_rows.select(*on, *left), aligned.select(*right))
    return replace(out, n=total).publish("sx_join", total)


def ss_filter(t: SteadyTable, pred: Column) -> SteadyTable:
    """Mark, sort, cut."""
    return select_rows(t, pred, method="sort")


def ss_group(t: SteadyTable, by: list[str], out: str, function: str, column: str | None, sort: str | None = None) -> SteadyTable:
    """Sort, sequential scan, and a second sort that drops what is no group's head."""
    ordered = tag_runs(fixed_sort(t, by, sort), by)
    own = ordered.with_columns(_v=F.when(F.col(REAL), F.lit(1) if function == "count" else F.col(column)).cast("long"))
    done = linear_scan(own, [Scan(out, "_v", "full", "sum" if function in ("sum", "count") else function)], "_tag")
    head = done.with_columns(_first=F.when((F.col("_tag") == 0) & F.col(REAL), 0).otherwise(1))
    last = fixed_sort(head, ["_first", *by], sort)
    groups = sum(collect_nodes(last, lambda x: int((x.column("_first").to_numpy() == 0).sum()), ["_first"]))
    cut = replace(last, df=last.df.withColumn(REAL, F.col(REAL) & (F.col("_first") == 0)))
    return cut.select(*by, out).cut(groups).publish("ss_group", groups)


def ss_fk_join(primary: SteadyTable, foreign: SteadyTable, on: list[str] | str, sort: str | None = None) -> SteadyTable:
    """Sort, sequential copy of the primary's payload, second sort, cut to the foreign table's size."""
    on = [on] if isinstance(on, str) else list(on)
    extra, own = [c for c in primary.columns if c not in on], [c for c in foreign.columns if c not in on]
    both = tag_runs(fixed_sort(stack(primary, foreign), [*on, "_tid"], sort), on)
    both = both.with_columns(_primary=F.col("_tid") == 0)
    copied = in_one_task(both, lambda one: duplicate(one, {**{f"_d{i}": c for i, c in enumerate(extra)}, "_has": "_primary"}, "_tag", how="linear"))
    hit = F.col(REAL) & (F.col("_tid") == 1) & F.coalesce(F.col("_has"), F.lit(False))
    cols = [F.col(f"_d{i}").alias(c) for i, c in enumerate(extra)]
    ready = replace(copied, df=copied.df.select(POS, F.coalesce(hit, F.lit(False)).alias(REAL), *on, *own, *cols, F.when(F.col("_tid") == 1, 0).otherwise(1).alias("_first")))
    return fixed_sort(ready, ["_first"], sort).select(*on, *own, *extra).cut(foreign.n).publish("ss_fk_join", foreign.n)


#: The most pairs that the quadratic join makes.
ALL_PAIRS = 1 << 26


def all_pairs_join(t0: DataFrame, t1: DataFrame, k0: str, k1: str) -> DataFrame:
    """Every pair of rows, ``real`` where the keys agree: n0 * n1 rows whatever the data. Refused beyond a limit."""
    if t0.count() * t1.count() > ALL_PAIRS:
        raise ValueError("too many pairs for the quadratic join")
    return t0.crossJoin(t1).withColumn("real", F.coalesce(F.col(k0) == F.col(k1), F.lit(False)))
