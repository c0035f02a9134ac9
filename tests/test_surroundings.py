"""Physical joins by their plans, sketches by their bounds, folders of streams on a cluster."""

import pytest
from pyspark.sql import functions as F

from steadyframe.functions import sketches
from steadyframe.plans.state_queries import JOIN_HINTS, hinted
from steadyframe.streaming import batches


@pytest.mark.parametrize("hint", JOIN_HINTS)
def test_a_hint_gives_its_join(spark, small, hint):
    plan = hinted(spark.read.parquet(f"{small}/customer.parquet"), spark.read.parquet(f"{small}/nation.parquet"), hint)
    text = plan._jdf.queryExecution().executedPlan().toString()
    assert JOIN_HINTS[hint] in text
    assert not any(other in text for h, other in JOIN_HINTS.items() if h != hint)


def test_count_min_is_never_less_and_adds_up(spark):
    rows = spark.range(5000).select(F.when(F.col("id") % 3 == 0, 7).when(F.col("id") % 1000 != 1, F.col("id") % 400).alias("k"))
    true = {r["k"]: r["n"] for r in rows.groupBy("k").agg(F.count("*").alias("n")).collect()}
    assert None in true
    whole = sketches.count_min(rows, "k", 4, 64)
    assert whole.count() <= 4 * 64
    found = {r["k"]: r["estimate"] for r in sketches.count_min_estimates(whole, rows.distinct(), "k", 4, 64).collect()}
    assert set(found) == set(true) and all(found[k] >= n for k, n in true.items())
    halves = [sketches.count_min(rows.where(F.xxhash64("k") % 2 == 0), "k", 4, 64), sketches.count_min(rows.where(F.xxhash64("k") % 2 != 0), "k", 4, 64)]
    added = halves[0].unionByName(halves[1]).groupBy("line", "cell").agg(F.sum("hits").alias("hits"))
    assert added.exceptAll(whole).isEmpty() and whole.exceptAll(added).isEmpty()


def test_count_min_of_nothing(spark):
    none = spark.range(0).withColumnRenamed("id", "k")
    asked = spark.range(3).withColumnRenamed("id", "k")
    assert {r["estimate"] for r in sketches.count_min_estimates(sketches.count_min(none, "k"), asked, "k").collect()} == {0}


def test_streams_of_a_cluster_need_a_shared_folder(spark):
    with pytest.raises(RuntimeError):
        batches.shared_folder(None, "spark://somewhere:7077")
    assert batches.shared_folder("s3a://x/y/", "spark://somewhere:7077") == "s3a://x/y"
    assert batches.shared_folder(None, "local[4]").startswith("file://")


def test_streams_without_rows(spark, tmp_path):
    from steadyframe.streaming import state

    spark.sql("SELECT 1L event_id, timestamp'2024-01-01' ts, 1L user_id, 'view' event_type, 1.0D value, '{}' props").where("false").write.parquet(f"{tmp_path}/events.parquet")
    assert state.running_totals(spark, str(tmp_path)).count() == 0
    assert state.interval_join(spark, str(tmp_path), "view", "purchase", "6 HOURS").count() == 0
