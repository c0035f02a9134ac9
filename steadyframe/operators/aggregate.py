"""Group-by of steady shape: sort, one pass of full scans, keep run heads."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column
from pyspark.sql import functions as F

from .compaction import compact
from .filters import cut_to
from .layout import POS, REAL, SteadyTable, number_rows, place
from .segscan import Scan, segscan_many, tag_runs
from .shuffling import blind_shuffle
from .sorting import fixed_sort


def group_agg(
    t: SteadyTable, by: list[str], aggs: dict[str, tuple[str, str | None]], truncate: bool = True, presorted: bool = False, final: str = "compact",
    pad: str | tuple[str, int] = "exact", sort: str | None = None, seed: int | None = None, level: str = "G1",
) -> SteadyTable:
    """One row per group: keys and aggregates {out: (function, column)}; sum, count, avg, min, max, count_distinct over integers.

    Nulls group together as keys and count as nothing in values. Values are 64-bit integers (money in cents); avg is a double.
    An empty ``aggs`` gives distinct keys. Without a cut t.n slots stay and nothing is published. ``presorted`` skips
    the sort. ``final='shuffle'`` permutes (under a secret seed unless one is given) and then keeps heads openly.
    """
    distinct = [c for f, c in aggs.values() if f == "count_distinct"]
    if len(set(distinct)) > 1:
        raise ValueError("one distinct count at a time")
    keys = [*by, *dict.fromkeys(distinct)]
    if by or distinct:
        ordered = t if presorted or (t.sorted_by[: len(keys)] == tuple(keys) and keys) else fixed_sort(t, keys, sort, level=level)
    else:
        ordered = t
    tagged = tag_runs(ordered, by) if by else ordered.with_columns(_tag=F.when(F.col(POS) == 0, 0).otherwise(1))
    if distinct:
        tagged = tag_runs(tagged, keys, "_tag2")
        tagged = tagged.with_columns(_new=(F.col(REAL) & (F.col("_tag2") == 0) & F.col(distinct[0]).isNotNull()).cast("long"))
    scans: list[Scan] = []
    value: dict[str, Column] = {}
    for k, (out, (function, column)) in enumerate(aggs.items()):
        own = f"_v{k}"
        null = F.col(column).isNull() if column else F.lit(False)
        here = F.col(REAL) & ~null
        if function in ("sum", "min", "max"):
            tagged = tagged.with_columns(**{own: F.when(here, F.col(column).cast("long"))})
            scans.append(Scan(f"_o{k}", own, "full", function))
            if function == "sum":
                tagged = tagged.with_columns(**{f"_n{k}": here.cast("long")})
                scans.append(Scan(f"_c{k}", f"_n{k}", "full"))
                value[out] = F.when(F.col(f"_c{k}") > 0, F.col(f"_o{k}"))
            else:
                value[out] = F.col(f"_o{k}")
        elif function in ("count", "avg"):
            tagged = tagged.with_columns(**{f"_n{k}": here.cast("long")})
            scans.append(Scan(f"_c{k}", f"_n{k}", "full"))
            value[out] = F.col(f"_c{k}")
            if function == "avg":
                tagged = tagged.with_columns(**{own: F.when(here, F.col(column).cast("long"))})
                scans.append(Scan(f"_s{k}", own, "full"))
                value[out] = F.when(F.col(f"_c{k}") > 0, F.col(f"_s{k}").cast("double") / F.col(f"_c{k}"))
        elif function == "count_distinct":
            scans.append(Scan(f"_o{k}", "_new", "full"))
            value[out] = F.col(f"_o{k}")
        else:
            raise ValueError(f"no such function: {function}")
    done = segscan_many(tagged, scans, "_tag", level) if scans else tagged
    head = F.col("_tag") == 0
    # The rows of a global aggregate may all be dummies: its one row is there all the same.
    real = (F.col(REAL) if by else F.lit(True)) & head
    shaped = replace(done, df=done.df.select(POS, real.alias(REAL), *by, *[v.alias(c) for c, v in value.items()]), sorted_by=())
    if not truncate:
        return shaped.publish("group", t.n)
    if final == "shuffle":
        mixed = blind_shuffle(shaped, seed)
        kept, n = number_rows(mixed.df.where(REAL).drop(POS))
        return place(kept, n, t.blocks, t.block_rows, t.trace, t.published, source=False).publish("group", n)
    front, n = compact(shaped, F.lit(True), level=level)
    return cut_to(replace(front, n=t.n), n, pad, "group")


def distinct_rows(t: SteadyTable, by: list[str], **how) -> SteadyTable:
    return group_agg(t, by, {}, **how)


