"""Simulators: what an operator's trace is, from public sizes alone; and the game that compares it with the real one.

A simulator never sees the data. It runs the same steps over rows that it makes up from the sizes, with the published output size forced. Equal
digests of real and simulated runs say that the trace (steps, tasks, rows of every exchange cell, network schedules) holds nothing else.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.aggregate import group_agg
from ..operators.compaction import compact
from ..operators.expansion import spread
from ..operators.filters import select_rows
from ..operators.join import join_fk, join_many
from ..operators.layout import SteadyTable, Trace, load
from ..operators.segscan import Scan, segscan_many
from ..operators.shuffling import blind_shuffle
from ..operators.sorting import fixed_sort


def _made_up(spark: SparkSession, n: int, blocks: int, trace: Trace, **cols) -> SteadyTable:
    df = spark.range(0, n, 1, 2).select(*[v.cast("long").alias(c) for c, v in cols.items()])
    return load(df, blocks=blocks, trace=trace)


def run_real(operator: str, blocks: int, *tables: DataFrame) -> tuple[Trace, dict]:
    """The trace of an operator over tables with columns k and v (v0, v1 for joins), and the sizes it published."""
    trace = Trace(measure=True)
    loaded = [load(t, blocks=blocks, trace=trace) for t in tables]
    return trace, OPERATORS[operator](*loaded)


def _sizes(t: SteadyTable) -> dict:
    return {"d": t.n}


def _scan(t: SteadyTable) -> dict:
    own = t.with_columns(_tag=F.when(F.col("k") % 3 == 0, 0).otherwise(1))
    segscan_many(own, [Scan("s", "v", "full")], "_tag")
    return {}


OPERATORS: dict[str, Callable] = {
    "segscan": _scan,
    "spread": lambda t, d=None: _sizes(spread(t, "v", d)),
    "join_many": lambda a, b, d=None: _sizes(join_many(a, b, "k", d_out=d)),
    "join_fk": lambda a, b: _sizes(join_fk(a, b, "k")),
    "filter": lambda t: _sizes(select_rows(t, F.col("v") > 0)),
    "filter_shuffle": lambda t: _sizes(select_rows(t, F.col("v") > 0, method="shuffle", seed=3)),
    "filter_keep_size": lambda t: _sizes(select_rows(t, F.col("v") > 0, truncate=False)),
    "group": lambda t: _sizes(group_agg(t, ["k"], {"s": ("sum", "v")})),
    "group_keep_size": lambda t: _sizes(group_agg(t, ["k"], {"s": ("sum", "v")}, truncate=False)),
    "compact": lambda t: (compact(t, F.col("v") > 0), {})[1],
    "sort": lambda t: (fixed_sort(t, ["k"]), {})[1],
    "shuffle": lambda t: (blind_shuffle(t, 3), {})[1],
}


def simulate(spark: SparkSession, operator: str, blocks: int, sizes: tuple[int, ...], d: int | None = None) -> Trace:
    """The trace from sizes: input sizes, and for operators that publish it the output size d."""
    trace = Trace(measure=True)
    i = F.col("id")
    if operator in ("join_many", "join_fk"):
        a = _made_up(spark, sizes[0], blocks, trace, k=i, v0=i)
        b = _made_up(spark, sizes[1], blocks, trace, k=-i - 1, v1=i)
        join_many(a, b, "k", d_out=d) if operator == "join_many" else join_fk(a, b, "k")
        return trace
    n = sizes[0]
    if operator == "spread":
        t = _made_up(spark, n, blocks, trace, k=i, v=F.lit(0))
        spread(t, "v", d)
    elif operator in ("filter", "filter_shuffle"):
        OPERATORS[operator](_made_up(spark, n, blocks, trace, k=i, v=(i < d).cast("long")))
    elif operator == "group":
        OPERATORS[operator](_made_up(spark, n, blocks, trace, k=F.least(i, F.lit(d - 1)), v=i))
    else:
        OPERATORS[operator](_made_up(spark, n, blocks, trace, k=i, v=i))
    return trace


def game(spark: SparkSession, operator: str, blocks: int, *tables: DataFrame) -> tuple[str, str]:
    """Digests of the real and the ideal run over the same public sizes."""
    real, out = run_real(operator, blocks, *tables)
    ideal = simulate(spark, operator, blocks, tuple(t.count() for t in tables), out.get("d"))
    return real.digest(), ideal.digest()


def native_trace(df: DataFrame) -> Trace:
    """What a plain plan shows: rows per task of its result. The negative control."""
    trace = Trace(measure=True)
    rows = df.groupBy(F.spark_partition_id().alias("t")).count().collect()
    trace.note("native", tuple(sorted((r["t"], r["count"]) for r in rows)))
    return trace
