import hashlib
import re
from collections import defaultdict

import numpy as np
import pyarrow as pa
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from steadyframe.llm import exact_dedup


def brute(rows):
    groups = defaultdict(list)
    for i, t in rows:
        groups[re.sub("[\x20\x09-\x0d]+", " ", t or "")].append(i)
    out = []
    for t, ids in groups.items():
        keep = min((i for i in ids if i is not None), default=None)
        sha = hashlib.sha256(t.encode()).hexdigest()
        kept = False
        for i in sorted(ids, key=lambda x: (x is None, x)):
            first = i == keep and not kept
            kept |= first
            out.append((i, keep, len(ids), first, sha))
    return sorted(out, key=str)


def test_groups_with_all_corner_cases(spark):
    rows = [(5, "a  b"), (3, "a\tb"), (9, "a\n\nb"), (3, "a b"), (7, None), (8, ""), (1, "x" * 300_000), (2, "x" * 300_000), (None, "lone"), (None, "a b"), (4, " "), (6, "A b"), (10, "a\u00a0b")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("digest", F.lit("clash")).repartition(5)
    got = exact_dedup.exact_groups(df, fan_in=2).drop("row_id", "second")
    assert sorted((tuple(r) for r in got.collect()), key=str) == brute(rows)


def test_deep_tree_and_hot_group(spark):
    rows = [(i, "hot" if i % 3 == 0 else f"t{i % 50}") for i in range(600)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    other = exact_dedup.exact_groups(df, fan_in=4, rows_per_task=40).drop("row_id", "second")
    assert sorted((tuple(r) for r in other.collect()), key=str) == brute(rows)
    got = exact_dedup.exact_groups(df, fan_in=2, rows_per_task=40, block_rows=3).drop("row_id", "second")
    assert sorted((tuple(r) for r in got.collect()), key=str) == brute(rows)


def test_empty_table(spark):
    assert exact_dedup.exact_groups(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_drop_copies_keeps_columns_and_one_of_repeats(spark):
    rows = [(1, "a", "x"), (1, "a", "x"), (2, "a", "y"), (3, None, None), (None, "b", "z")]
    for how in ({}, {"most_sent": 0}):
        out = exact_dedup.drop_copies(spark.createDataFrame(rows, "doc_id long, text string, kept string"), **how)
    assert out.columns == ["doc_id", "text", "kept"]
    assert sorted(((r.doc_id, r.text) for r in out.collect()), key=str) == sorted([(1, "a"), (3, None), (None, "b")], key=str)


RUNS = st.lists(st.lists(st.tuples(st.integers(0, 9), st.integers(0, 2), st.none() | st.integers(0, 5)), max_size=12), max_size=5)


@given(RUNS, st.integers(1, 4))
def test_merge_of_sorted_runs_against_a_dictionary(runs, size):
    """Runs are cut into blocks that come by their first digests; ties in the first eight bytes are decided by the rest."""
    blocks, want = [], defaultdict(list)
    for k, run in enumerate(runs):
        rows = sorted({(a, b): i for a, b, i in run}.items())
        for (a, b), i in rows:
            want[a, b].append((i is None, i or 0, k))
        for at in range(0, len(rows), size):
            part = rows[at : at + size]
            cols = {
                "digest": pa.array([bytes([0] * 7 + [a]) + bytes([0] * 16) + bytes([0] * 7 + [b]) for (a, b), _ in part], pa.binary()), "n_bytes": pa.array([1] * len(part), pa.int64()),
                "second": pa.array([-b for (_, b), _ in part], pa.int64()), "keep_id": pa.array([i for _, i in part], pa.int64()), "keep_row": pa.array([k] * len(part), pa.int64()),
                "copies": pa.array([1] * len(part), pa.int64()), "runs": pa.array([[k]] * len(part), pa.list_(pa.int32())),
            }
            blocks.append(pa.table(cols))
    merge, got = exact_dedup.Merge(2), []
    for b in sorted(blocks, key=lambda t: t.column("digest")[0].as_py()):
        got.append(merge.add(b))
    got = [r for t in [*got, merge.end()] if t is not None for r in t.to_pylist()]
    assert [r["digest"] for r in got] == sorted(r["digest"] for r in got)
    assert [(r["digest"][7], r["digest"][31]) for r in got] == sorted(want)
    for r in got:
        rows = want[r["digest"][7], r["digest"][31]]
        assert (r["keep_id"] is None, r["keep_id"] or 0, r["keep_row"]) == min(rows)
        assert r["copies"] == len(rows) and sorted(r["runs"]) == sorted(k for _, _, k in rows)
    assert np.array_equal(exact_dedup._order(np.zeros((0, 6), dtype=np.uint64)), [])
