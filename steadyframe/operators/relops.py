"""Operators around the core ones that reuse its primitives and so keep its shape."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .compaction import compact
from .filters import cut_to
from .join import join_many, semi_or_anti
from .layout import POS, REAL, SteadyTable, keep, resize, stack, to_blocks
from .segscan import Scan, duplicate, segscan_many, tag_runs
from .shuffling import blind_shuffle
from .sorting import fixed_sort


def left_outer(t0: SteadyTable, t1: SteadyTable, on: list[str] | str, pad: str | tuple[str, int] = "exact") -> SteadyTable:
    """Inner pairs, then t0.n slots that hold the rows of t0 without a partner."""
    inner, alone = join_many(t0, t1, on, pad), semi_or_anti(t0, t1, on, "anti")
    out = stack(inner, alone)
    return replace(out, df=out.df.drop("_tid"), sorted_by=()).publish("left_outer", inner.n + alone.n)


def right_outer(t0: SteadyTable, t1: SteadyTable, on: str) -> SteadyTable:
    """Rows of t1 with their partners in t0, or nulls."""
    return left_outer(t1, t0, on)


def full_outer(t0: SteadyTable, t1: SteadyTable, on: list[str] | str, pad: str | tuple[str, int] = "exact") -> SteadyTable:
    left, alone = left_outer(t0, t1, on, pad), semi_or_anti(t1, t0, on, "anti")
    out = stack(left, alone)
    return replace(out, df=out.df.drop("_tid"), sorted_by=()).publish("full_outer", left.n + alone.n)


def as_of(left: SteadyTable, right: SteadyTable, on: str, time: str) -> SteadyTable:
    """Each left row with the last right row of its key at or before its time (nulls where there is none): left.n slots.

    Both tables are stacked and sorted by key, time and table, right rows first; right values are then copied down.
    """
    extra = [c for c in right.columns if c not in (on, time)]
    both = stack(right, left)
    ordered = tag_runs(fixed_sort(both, [on, time, "_tid"]), [on])
    is_right = (F.col("_tid") == 0) & F.col(REAL)
    # A segment begins at each right row, and at each key so that nothing crosses over.
    tagged = ordered.with_columns(_start=F.when(is_right | (F.col("_tag") == 0), 0).otherwise(1), _from_right=is_right)
    names = {**{f"_d{i}": c for i, c in enumerate(extra)}, "_dt": time, "_has": "_from_right"}
    copied = duplicate(tagged, names, "_start")
    has = F.coalesce(F.col("_has"), F.lit(False))
    cols = [F.when(has, F.col(f"_d{i}")).alias(c) for i, c in enumerate(extra)]
    ready = replace(copied, df=copied.df.select(POS, REAL, *left.columns, *cols, F.when(has, F.col("_dt")).alias(f"{time}_right"), ((F.col("_tid") == 1) & F.col(REAL)).alias("_hit")))
    front, _ = compact(ready, F.col("_hit"))
    out = replace(front, df=front.df.withColumn(REAL, F.coalesce(F.col("_hit"), F.lit(False))).drop("_hit"))
    return resize(out, left.n, min(out.block_rows, left.block_rows)) if out.blocks == left.blocks else out.cut(left.n)


def ranked(t: SteadyTable, by: list[str], order: list[str]) -> SteadyTable:
    """Adds row_number, rank and dense_rank within ``by`` in order of ``order``."""
    ordered = fixed_sort(t, [*by, *order])
    tagged = tag_runs(tag_runs(ordered, by), [*by, *order], "_tag2")
    own = tagged.with_columns(_one=F.lit(1).cast("long"), _fresh=F.when(F.col("_tag2") == 0, 1).otherwise(0).cast("long"))
    done = segscan_many(own, [Scan("row_number", "_one", "prefix", "sum", True), Scan("dense_rank", "_fresh", "prefix", "sum", True)], "_tag")
    done = done.with_columns(_head=F.when(F.col("_tag2") == 0, F.col("row_number")).cast("long"))
    done = duplicate(done, {"rank": "_head"}, "_tag2")
    return replace(done, df=keep(done.df.drop("_tag", "_tag2", "_one", "_fresh", "_head")))


def top_per_group(t: SteadyTable, by: list[str], order: list[str], k: int) -> SteadyTable:
    """Rows whose row_number is at most k; others become dummies, so the length stays."""
    done = ranked(t, by, order)
    return replace(done, df=done.df.withColumn(REAL, F.col(REAL) & (F.col("row_number") <= k)))


def top(t: SteadyTable, order: list[str], k: int) -> SteadyTable:
    """The first k rows in order: k is public."""
    return fixed_sort(t, order).cut(min(k, t.n)).publish("top", k)


def sample(t: SteadyTable, k: int, seed: int) -> SteadyTable:
    """Exactly k slots drawn without return: shuffle blindly and cut. Dummies are drawn like rows."""
    return blind_shuffle(t, seed).cut(min(k, t.n)).publish("sample", k)


def shifted(t: SteadyTable, by: list[str], order: list[str], column: str, out: str = "lag") -> SteadyTable:
    """The value of the row before in its group."""
    ordered = tag_runs(fixed_sort(t, [*by, *order]), by)
    moved = ordered.df.select((F.col(POS) + 1).alias(POS), F.col(column).alias("_prev"))
    # Both sides are dealt by place, so the join's traffic follows from sizes.
    found = ordered.df.join(moved, POS, "left").withColumn(out, F.when(F.col("_tag") == 1, F.col("_prev"))).drop("_prev", "_tag")
    return to_blocks(replace(ordered, df=found), "shift")


def set_operation(t0: SteadyTable, t1: SteadyTable, columns: list[str], how: str) -> SteadyTable:
    """union_all, union, intersect_all, intersect, except_all, except over ``columns``; nulls are equal. n0 + n1 slots at most.

    In a run of equal rows with a of t0 and b of t1 the k-th row of t0 is kept by comparing k with b.
    """
    both = stack(t0.select(*columns), t1.select(*columns))
    if how == "union_all":
        return replace(both, df=both.df.drop("_tid")).publish(how, both.n)
    ordered = tag_runs(fixed_sort(both, [*columns, "_tid"]), columns)
    own = ordered.with_columns(_is0=(F.col(REAL) & (F.col("_tid") == 0)).cast("long"), _is1=(F.col(REAL) & (F.col("_tid") == 1)).cast("long"))
    done = segscan_many(own, [Scan("_k", "_is0"), Scan("_b", "_is1", "full")], "_tag")
    first, k, b = F.col("_tag") == 0, F.col("_k"), F.col("_b")
    own_row = F.col("_tid") == 0
    rule = {
        "union": first, "intersect_all": own_row & (k < b), "intersect": own_row & (k == 0) & (b > 0),
        "except_all": own_row & (k >= b), "except": own_row & (k == 0) & (b == 0),
    }[how]
    return replace(done, df=done.df.withColumn(REAL, F.col(REAL) & rule).select(POS, REAL, *columns)).publish(how, done.n)


def grouping_sets(df: DataFrame, sets: list[list[str]], keys: list[str]) -> DataFrame:
    """Each row once per set with the keys outside it nulled: input for one group-by. The number of sets is public."""
    copies = F.explode(F.array(*[F.lit(i) for i in range(len(sets))])).alias("_set")
    wide = df.select("*", copies)
    for c in keys:
        member = [F.lit(i) for i, s in enumerate(sets) if c in s]
        wide = wide.withColumn(c, F.when(F.col("_set").isin(*member), F.col(c)) if member else F.lit(None).cast(wide.schema[c].dataType))
    return wide


def padded(t: SteadyTable, count: int, pad: str | tuple[str, int]) -> SteadyTable:
    return cut_to(t, count, pad, "pad")
