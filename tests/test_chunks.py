"""Rows that go through Spark in chunks: kept, dealt out, filled up, and sorted by one number."""

import threading

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F

from steadyframe.operators.layout import POS, REAL, Trace, keep, place, source_of
from steadyframe.operators.sorting import _one_number, _order
from steadyframe.plans.op_queries import _side_by_side


def test_kept_rows_lie_in_few_chunks(spark):
    df = spark.range(0, 100_000, 1, 3).select("id", F.when(F.col("id") % 3 > 0, F.col("id").cast("string")).alias("s"))
    kept = keep(df)
    assert source_of(kept)[0].count() <= 6
    assert kept.rdd.getNumPartitions() == 3
    assert [tuple(r) for r in kept.collect()] == [tuple(r) for r in df.collect()]


def test_dummies_are_not_sent(spark):
    trace = Trace(measure=True)
    t = place(spark.range(5).select(F.col("id").alias(POS), F.lit(True).alias(REAL), (F.col("id") * 2).alias("v")), 5, 4, 8, trace)
    rows = sorted(tuple(r) for r in t.df.collect())
    assert rows == sorted([(i, i < 5, 2 * i if i < 5 else None) for i in range(32)], key=lambda r: r[0])
    assert sum(n for _, _, n in next(s for s in trace.steps if s[0] == "place")[2]) == 5


def test_order_by_one_number_is_that_of_the_library():
    rng = np.random.default_rng(5)
    n = 5_000
    table = pa.table({
        POS: pa.array(np.arange(n)), REAL: pa.array(rng.random(n) < 0.8), "a": pa.array(rng.integers(-9, 9, n), mask=rng.random(n) < 0.1),
        "b": pa.array(rng.integers(-(2**40), 2**40, n)), "wide": pa.array(rng.integers(-(2**62), 2**62, n)), "_tie": pa.array(rng.permutation(n)),
    })
    for keys in (["a", "_tie"], ["a"], ["a", "b"], ["b", "_tie"]):
        want = pc.sort_indices(table, sort_keys=[(REAL, "descending"), *[(k, "ascending") for k in keys], (POS, "ascending")], null_placement="at_start").to_numpy()
        assert _one_number(table, keys) is not None
        assert np.array_equal(_order(table, keys), want)
    assert _one_number(table, ["wide", "_tie"]) is None


def test_operators_run_side_by_side(spark):
    both = threading.Barrier(2, timeout=20)
    found = _side_by_side(spark, {"a": lambda: both.wait() >= 0 and 1, "b": lambda: both.wait() >= 0 and 2})
    assert list(found.items()) == [("a", 1), ("b", 2)]
