"""Connected components: forests per task, then least labels with pointer jumping, all in joins."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import hot_keys, join_hot, materialise, tidy

#: Links that a task turns into a forest.
LINKS_PER_TASK = 200_000


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A task's links as links from each node to the least node that it reaches in this task."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while (p := up.setdefault(x, x)) != x:
            up[x] = up[p]
            x = up[x]
        return x

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = root(a), root(b)
            if a != b:
                up[max(a, b)] = min(a, b)
    pairs = [(x, r) for x in list(up) if (r := root(x)) != x]
    yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in pairs], pa.int64()), pa.array([p[1] for p in pairs], pa.int64())], names=["a", "b"])


def connected(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """node, label of every node of the links; label is the least node that it reaches.

    Tasks first reduce their links, at most about ``LINKS_PER_TASK`` each, to forests. Then in each round a node takes the least label
    of its neighbours and its label's label; rounds end when none changes.
    """
    own = links.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b")
    tasks = max(4, -(-own.count() // LINKS_PER_TASK))
    trees = own.repartition(tasks).mapInArrow(tidy(_forest), "a long, b long").select(F.col("a").alias("node"), F.col("b").alias("other"))
    trees = materialise(trees.distinct(), "forest")
    both = trees.unionByName(trees.select(F.col("other").alias("node"), F.col("node").alias("other")))
    labels = materialise(both.groupBy("node").agg(F.least(F.col("node"), F.min("other")).alias("label"), F.count("*").alias("links")), "labels0")
    # The root of a large forest has most links of all.
    hot = materialise(hot_keys(labels, "node", "links", tasks * LINKS_PER_TASK), "hot").select(F.col("__sf_hot"))
    labels = labels.select("node", "label")
    k = 0
    while True:
        k += 1
        seen = join_hot(both, labels.select(F.col("node").alias("other"), "label"), "other", hot, by=("node",)).groupBy("node").agg(F.min("label").alias("near"))
        step = labels.join(seen, "node").select("node", "label", F.least("label", "near").alias("next"))
        jump = labels.select(F.col("node").alias("at"), F.col("label").alias("far"))
        least = F.least("next", F.coalesce("far", "next"))
        new = join_hot(step, jump.withColumnRenamed("at", "next"), "next", hot, "left", by=("node",)).select("node", least.alias("label"), (least != F.col("label")).alias("changed"))
        new = materialise(new, f"labels{k}")
        labels = new.select("node", "label")
        if not new.where("changed").limit(1).count():
            return labels


def merged(labels: DataFrame, links: DataFrame) -> DataFrame:
    """Labels after more links: only the links between labels are joined anew."""
    a, b = (labels.select(F.col("node").alias(c), F.col("label").alias(f"l{c}")) for c in ("a", "b"))
    found = links.join(a, "a", "left").join(b, "b", "left")
    between = materialise(found.select(F.coalesce("la", "a").alias("a"), F.coalesce("lb", "b").alias("b")).where("a <> b").distinct(), "between")
    top = connected(between).select(F.col("node").alias("label"), F.col("label").alias("over"))
    ends = F.explode(F.array(F.struct("a", "la"), F.struct(F.col("b").alias("a"), F.col("lb").alias("la")))).alias("x")
    fresh = found.select(ends).where("x.la IS NULL").select(F.col("x.a").alias("node"), F.col("x.a").alias("label")).distinct()
    both = labels.unionByName(fresh)
    return materialise(both.join(top, "label", "left").select("node", F.coalesce("over", "label").alias("label")), "labels")
