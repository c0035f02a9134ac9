"""Traces depend on public sizes alone; and what is known to leak is caught."""

import random

import pytest
from pyspark.sql import functions as F

from steadyframe.operators import baselines, layout
from steadyframe.operators.layout import Trace
from steadyframe.plans import audit, simulate, workloads
from steadyframe.plans.pipeline import Pipeline


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema).repartition(2)


def keys(kind, n, seed=1):
    r = random.Random(seed)
    return {"sorted": list(range(n)), "reversed": list(range(n))[::-1], "equal": [5] * n, "random": [r.randrange(n) for _ in range(n)]}[kind]


@pytest.mark.parametrize("operator", ["segscan", "compact", "sort", "shuffle", "filter_keep_size", "group_keep_size"])
@pytest.mark.parametrize("blocks", [1, 4])
def test_operators_that_publish_nothing(spark, operator, blocks):
    n = 90
    digests = {simulate.run_real(operator, blocks, frame(spark, [(k, i % 3 - 1) for i, k in enumerate(keys(kind, n))], "k long, v long"))[0].digest() for kind in ("sorted", "equal", "random")}
    assert digests == {simulate.simulate(spark, operator, blocks, (n,)).digest()}
    big = simulate.simulate(spark, operator, blocks, (3 * layout.shape_for(spark, 1)[1] * blocks * 16,))
    assert big.digest() not in digests


@pytest.mark.parametrize("profile", ["pairs", "fours", "tall"])
def test_join_of_equal_sizes_and_unlike_skew(spark, profile):
    a, b = workloads.synthetic_pair(spark, 64, profile)
    a, b = a.select(F.col("key").alias("k"), F.col("rid0").alias("v0")), b.select(F.col("key").alias("k"), F.col("rid1").alias("v1"))
    real, out = simulate.run_real("join_many", 2, a, b)
    assert out["d"] == 128 and real.digest() == simulate.simulate(spark, "join_many", 2, (64, 64), 128).digest()


def test_filters_groups_and_spreads_publish_their_size(spark):
    n = 80
    for operator, rows in {
        "filter": [(i, 1 if i % 4 == 0 else 0) for i in range(n)], "filter_shuffle": [(i, 1 if i < 20 else -1) for i in range(n)], "group": [(i % 9, i) for i in range(n)], "spread": [(i, i % 3) for i in range(n)],
    }.items():
        real, ideal = simulate.game(spark, operator, 2, frame(spark, rows, "k long, v long"))
        assert real == ideal, operator


def test_foreign_key_join_publishes_nothing(spark):
    primary = frame(spark, [(i, i) for i in range(20)], "k long, v0 long")
    found = {simulate.game(spark, "join_fk", 2, primary, frame(spark, [(k, i) for i in range(60)], "k long, v1 long")) for k in (0, 7, 99)}
    assert len({x for pair in found for x in pair}) == 1


def test_negative_controls(spark):
    """A plain join, and the baseline with branching moves, show the data."""
    n = 64
    a = frame(spark, [(k, i) for i, k in enumerate(keys("sorted", n))], "k long, x long")
    b = frame(spark, [(k, i) for i, k in enumerate(keys("equal", n))], "k long, x long")
    plain = {simulate.native_trace(t.join(t.withColumnRenamed("x", "y"), "k")).digest() for t in (a, b)}
    assert len(plain) == 2
    seen = {}
    for moves in ("branching", "masked"):
        digests = set()
        for order in (1, 37):
            rows = [(order * i % n, i) for i in range(n)]
            trace = Trace(measure=True)
            left = layout.load(spark.createDataFrame(rows, "k long, x long"), ["x"], blocks=1, trace=trace)
            right = layout.load(spark.createDataFrame(rows, "k long, y long"), ["y"], blocks=1, trace=trace)
            baselines.sx_join(left, right, "k", moves)
            digests.add(trace.digest())
        seen[moves] = len(digests)
    assert seen == {"branching": 2, "masked": 1}


@pytest.mark.parametrize("reveal", ["each", "final", "none"])
def test_chains_give_the_same_rows_whatever_they_reveal(spark, small, reveal):
    groups, p = workloads.h3_chain(spark, small, reveal)
    assert groups.rows().count() == 136
    shown = [x.operator for x in p.published() if x.d_out is not None]
    assert shown == {"each": ["filter"] * 3 + ["group"], "final": ["group"], "none": []}[reveal]


def test_plan_audit(spark, small):
    t = spark.read.parquet(f"{small}/events.parquet")
    assert audit.check_plan(t.where("value > 300").groupBy("user_id").count())
    placed = t.select("event_id").repartitionById(4, F.pmod("event_id", F.lit(4)).cast("int"))
    assert audit.check_plan(placed) == [] and audit.count_exchanges(placed) >= 1


def test_pipeline_refuses_unknown_choices():
    with pytest.raises(ValueError):
        Pipeline("some")


def test_blocks_made_on_demand_publish_sizes_only(spark, monkeypatch):
    from steadyframe.operators import join

    monkeypatch.setattr(join, "by_blocks", lambda n0, n1, size: True)
    ideal = simulate.simulate(spark, "join_many", 2, (64, 64), 128)
    assert "made" in {s[0] for s in ideal.steps}
    for profile in ("pairs", "fours", "tall"):
        a, b = workloads.synthetic_pair(spark, 64, profile)
        a, b = a.select(F.col("key").alias("k"), F.col("rid0").alias("v0")), b.select(F.col("key").alias("k"), F.col("rid1").alias("v1"))
        real, out = simulate.run_real("join_many", 2, a, b)
        assert out["d"] == 128 and real.digest() == ideal.digest()
