import pytest
from pyspark.sql import functions as F

from steadyframe.operators import layout
from steadyframe.plans.sqlsurface import SteadySession
from steadyframe.sources import io
from steadyframe.streaming import batches


def test_blocks_of_text_are_of_one_width(spark):
    df = spark.createDataFrame([("a",), ("é" * 3,), ("",)], "t string")
    out = df.select("t", io.pack_text("t", 10).alias("b"))
    assert {len(r.b) for r in out.collect()} == {14}
    assert all(r.t == r.u for r in out.select("t", io.unpack_text("b").alias("u")).collect())
    with pytest.raises(Exception, match="wider"):
        df.select(io.pack_text("t", 2)).collect()


def test_steady_files_have_equal_rows(spark, tmp_path):
    t = layout.load(spark.range(50).select(F.col("id").alias("k")), blocks=4)
    io.write_steady(t, str(tmp_path / "x"))
    import pyarrow.parquet as pq

    assert {pq.read_metadata(f).num_rows for f in (tmp_path / "x").glob("*.parquet")} == {t.block_rows}


def test_sql_surface(spark):
    s = SteadySession(spark)
    s.register("a", spark.createDataFrame([(1, 2), (1, 3), (2, 4)], "k long, v long"))
    s.register("p", spark.createDataFrame([(1, "x"), (2, "y")], "k long, name string"))
    assert sorted(map(tuple, s.sql("SELECT k, sum(v) AS s FROM a GROUP BY k").collect())) == [(1, 5), (2, 4)]
    assert [tuple(r) for r in s.sql("SELECT * FROM a WHERE v > 3").collect()] == [(2, 4)]
    assert s.sql("SELECT * FROM a FOREIGN JOIN p USING (k)").count() == 3
    with pytest.raises(ValueError):
        s.sql("SELECT v FROM a ORDER BY v")
    with pytest.raises(KeyError):
        s.sql("SELECT * FROM nope WHERE v > 3")


def test_batches_are_cut_at_their_cap_and_filled_to_it(spark):
    rows = spark.range(10).select(F.col("id").alias("event_id"))
    parts = batches.padded_batch(rows, 4, "event_id")
    assert [p.rows().count() for p in parts] == [4, 4, 2]
    assert [p.rows(real_only=False).count() for p in parts] == [4, 4, 4]
    few, none = (batches.padded_batch(rows.where(F.col("event_id") < k), 64, "event_id") for k in (5, 0))
    assert [[(p.n, p.blocks, p.block_rows, p.df.count()) for p in x] for x in (few, none)] == [[(64, few[0].blocks, few[0].block_rows, few[0].size)]] * 2
    assert sorted(r["event_id"] for p in parts for r in p.rows().collect()) == list(range(10))


def test_reserved_names_are_refused(spark):
    with pytest.raises(ValueError):
        layout.load(spark.range(3).select(F.col("id").alias("_pos")))
