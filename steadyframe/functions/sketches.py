"""Sketches that merge by adding or by union, in built-in functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Counters of a count-min sketch: rows, and cells of each.
DEPTH, WIDTH = 5, 4096


def _cells(key: Column, depth: int, width: int) -> Column:
    """The cell of each row of counters that a key falls into."""
    return F.explode(F.array(*[F.struct(F.lit(r).alias("line"), F.pmod(F.xxhash64(F.lit(r), key), F.lit(width)).alias("cell")) for r in range(depth)]))


def count_min(df: DataFrame, key: str, depth: int = DEPTH, width: int = WIDTH) -> DataFrame:
    """(line, cell, hits): at most depth * width rows, whatever df holds; sketches of two tables add up. Null is a key like others."""
    return df.select(_cells(F.col(key), depth, width).alias("_s")).groupBy("_s.line", "_s.cell").agg(F.count("*").alias("hits"))


def count_min_estimates(sketch: DataFrame, keys: DataFrame, key: str, depth: int = DEPTH, width: int = WIDTH) -> DataFrame:
    """(key, estimate) for distinct keys: never less than the true count. The sketch has at most depth * width rows and is broadcast."""
    asked = keys.select(key, _cells(F.col(key), depth, width).alias("_s")).select(key, "_s.line", "_s.cell")
    return asked.join(F.broadcast(sketch), ["line", "cell"], "left").groupBy(key).agg(F.min(F.coalesce("hits", F.lit(0))).alias("estimate"))


def merged_distinct(df: DataFrame, parts: list[str], key: str, bits: int = 14) -> DataFrame:
    """One row with the estimated number of distinct keys, from sketches of each part that are united."""
    each = df.groupBy(*parts).agg(F.hll_sketch_agg(key, F.lit(bits)).alias("_sketch"))
    return each.agg(F.hll_sketch_estimate(F.hll_union_agg("_sketch")).alias("estimate"))
