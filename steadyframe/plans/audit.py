"""Checks of physical plans: what a steady plan must not have."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

#: Plan nodes whose traffic follows the data.
UNSTEADY = ("hashpartitioning", "rangepartitioning", "AQEShuffleRead", "HashAggregate(keys=[", "SortMergeJoin", "ShuffledHashJoin", "BroadcastHashJoin")
PUSHED = re.compile(r"PushedFilters: \[[^\]]+\]")

#: Session settings under which Spark's own choices do not follow the data; the caller sets them, the engine never does.
STEADY_CONF = {
    "spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.parquet.filterPushdown": "false",
    "spark.sql.optimizer.runtime.bloomFilter.enabled": "false", "spark.sql.optimizer.dynamicPartitionPruning.enabled": "false",
}


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def check_plan(df: DataFrame) -> list[str]:
    """What makes the plan of ``df`` unsteady; empty if nothing does."""
    text = plan_text(df)
    return [x for x in UNSTEADY if x in text] + PUSHED.findall(text)


def count_exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange\b", plan_text(df)))
