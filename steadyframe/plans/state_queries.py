"""More surrounding operators: streams with state, physical joins, sketches, relative ranks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sketches
from ..operators import relops
from ..operators.layout import load
from ..sources.io import table
from ..streaming import state

QUERIES: dict = {}
SQL: dict[str, str] = {}


def ext(name: str, sql: str):
    def add(f):
        QUERIES[name], SQL[name] = f, sql
        return f

    return add


@ext("ext_right_outer", "SELECT c_custkey, o_orderkey, c_nationkey FROM (SELECT o_custkey AS c_custkey, o_orderkey FROM orders) RIGHT JOIN (SELECT c_custkey, c_nationkey FROM customer) USING (c_custkey)")
def right_outer(s, d):
    orders, customers = table(s, d, "orders", F.col("o_custkey").alias("c_custkey"), "o_orderkey"), table(s, d, "customer", "c_custkey", "c_nationkey")
    return relops.right_outer(load(orders), load(customers), "c_custkey").rows()


@ext("ext_percent_rank", "SELECT o_orderkey, percent_rank() OVER w AS part, cume_dist() OVER w AS up_to FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def percent_rank(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(s, d, "orders").select("o_orderkey", F.percent_rank().over(w).alias("part"), F.cume_dist().over(w).alias("up_to"))


#: Hints and the operator that each asks for.
JOIN_HINTS = {"broadcast": "BroadcastHashJoin", "shuffle_hash": "ShuffledHashJoin", "merge": "SortMergeJoin"}


def hinted(customers: DataFrame, nations: DataFrame, hint: str) -> DataFrame:
    """Customers with the names of their nations by the join that the hint asks for; nations are 25 rows by definition of the schema."""
    return customers.join(nations.hint(hint), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")


@ext("ext_physical_joins", "SELECT kind, c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey, (SELECT unnest(['broadcast', 'shuffle_hash', 'merge']) AS kind)")
def physical_joins(s, d):
    out = None
    for hint in JOIN_HINTS:
        one = hinted(table(s, d, "customer"), table(s, d, "nation"), hint).withColumn("kind", F.lit(hint))
        out = one if out is None else out.unionByName(one)
    return out


@ext("ext_count_min", "SELECT TRUE AS never_less, TRUE AS close")
def count_min(s, d):
    """Whether no estimate is below the true count, and nearly all (99 %) are above it by no more than 4 of all rows a cell."""
    keys = table(s, d, "lineitem", "l_partkey")
    exact = keys.groupBy("l_partkey").agg(F.count("*").alias("n"))
    both = exact.join(sketches.count_min_estimates(sketches.count_min(keys, "l_partkey"), exact, "l_partkey"), "l_partkey")
    over = F.col("estimate") - F.col("n")
    found = both.agg(F.min(over).alias("least"), F.sum("n").alias("rows"), F.percentile_approx(over, 0.99, 10_000).alias("most"))
    return found.select((F.col("least") >= 0).alias("never_less"), (F.col("most") * sketches.WIDTH <= 4 * F.col("rows") + sketches.WIDTH).alias("close"))


@ext("ext_merged_distinct", "SELECT TRUE AS within")
def merged_distinct(s, d):
    """Sketches of each flag, united: within 5 % of the exact number."""
    rows = table(s, d, "lineitem", "l_returnflag", "l_orderkey")
    exact = rows.agg(F.countDistinct("l_orderkey").alias("n"))
    return sketches.merged_distinct(rows, ["l_returnflag"], "l_orderkey").crossJoin(F.broadcast(exact)).select((F.abs(F.col("estimate") - F.col("n")) <= 0.05 * F.col("n")).alias("within"))


@ext("ext_stream_sliding", "WITH b AS (SELECT time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01') AS start, event_type FROM events) SELECT strftime(start - to_days(k), '%Y-%m-%d') AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM b, (SELECT unnest([0, 1]) AS k) GROUP BY ALL")
def stream_sliding(s, d):
    return state.sliding(s, d, "2 days", "1 day").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@ext("ext_stream_dedup_within", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup_within(s, d):
    return state.distinct_within(s, d)


@ext("ext_stream_interval_join", "SELECT v.event_id AS first_id, p.event_id AS then_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts BETWEEN v.ts AND v.ts + INTERVAL '6 hours' WHERE v.event_type = 'view' AND p.event_type = 'purchase'")
def stream_interval_join(s, d):
    return state.interval_join(s, d, "view", "purchase", "6 HOURS")


@ext("ext_stream_running_totals", "SELECT user_id, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS c FROM events GROUP BY 1")
def stream_running_totals(s, d):
    return state.running_totals(s, d)
