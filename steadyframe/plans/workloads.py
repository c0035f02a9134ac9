"""Experiment workloads over the given tables, by the steady operators, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.filters import select_rows
from ..operators.aggregate import group_agg
from ..operators.join import join_fk, join_many
from ..operators.layout import REAL, SteadyTable, load
from ..operators.relops import top
from ..sources.io import cents, table
from .pipeline import Pipeline

QUERIES: dict = {}
SQL: dict[str, str] = {}


def workload(name: str, sql: str):
    def add(f):
        QUERIES[name], SQL[name] = f, sql
        return f

    return add


def _two(spark: SparkSession, d: str, left: tuple, right: tuple, distinct: bool = False) -> tuple[SteadyTable, SteadyTable]:
    made = []
    for name, *cols in (left, right):
        df = table(spark, d, name, *cols)
        made.append(load(df.distinct() if distinct else df))
    return made[0], made[1]


@workload("wl_sq1", "SELECT s_nationkey, s_suppkey, c_custkey FROM supplier JOIN customer ON s_nationkey = c_nationkey")
def sq1(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("supplier", "s_nationkey", "s_suppkey"), ("customer", F.col("c_nationkey").alias("s_nationkey"), "c_custkey"))
    return join_many(a, b, "s_nationkey").rows()


@workload("wl_sq2", "SELECT a.s_nationkey, a.s_suppkey AS s1, b.s_suppkey AS s2 FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey")
def sq2(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("supplier", "s_nationkey", F.col("s_suppkey").alias("s1")), ("supplier", "s_nationkey", F.col("s_suppkey").alias("s2")))
    return join_many(a, b, "s_nationkey").rows()


@workload("wl_sq3", "SELECT a.c_nationkey, a.c_custkey AS c1, b.c_custkey AS c2 FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey")
def sq3(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("customer", "c_nationkey", F.col("c_custkey").alias("c1")), ("customer", "c_nationkey", F.col("c_custkey").alias("c2")))
    return join_many(a, b, "c_nationkey").rows()


@workload("wl_fk", "SELECT l_orderkey AS o_orderkey, l_partkey, l_suppkey, l_linenumber, o_custkey, o_totalprice FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def fk(spark: SparkSession, d: str) -> DataFrame:
    orders, lines = _two(spark, d, ("orders", "o_orderkey", "o_custkey", "o_totalprice"), ("lineitem", F.col("l_orderkey").alias("o_orderkey"), "l_partkey", "l_suppkey", "l_linenumber"))
    return join_fk(orders, lines, "o_orderkey").rows()


@workload("wl_synth", "SELECT a.event_id // 2 AS k, a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.event_id // 2 = b.event_id // 2")
def synth(spark: SparkSession, d: str) -> DataFrame:
    k = F.floor(F.col("event_id") / 2).alias("k")
    a, b = _two(spark, d, ("events", k, F.col("event_id").alias("e1")), ("events", k, F.col("event_id").alias("e2")))
    return join_many(a, b, "k").rows()


@workload("wl_one_to_all", "SELECT CAST(0 AS BIGINT) AS k, r_name, s_suppkey FROM region, supplier WHERE r_regionkey = 0")
def one_to_all(spark: SparkSession, d: str) -> DataFrame:
    zero = F.lit(0).cast("long").alias("k")
    a = load(table(spark, d, "region").where("r_regionkey = 0").select(zero, "r_name"))
    return join_many(a, load(table(spark, d, "supplier", zero, "s_suppkey")), "k").rows()


@workload("wl_se1", "SELECT o_custkey, o_orderkey, event_id FROM orders JOIN events ON o_custkey = user_id")
def se1(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("orders", "o_custkey", "o_orderkey"), ("events", F.col("user_id").alias("o_custkey"), "event_id"))
    return join_many(a, b, "o_custkey").rows()


@workload("wl_se2", "SELECT a.o_custkey, a.o_orderkey AS o1, b.o_orderkey AS o2 FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey")
def se2(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("orders", "o_custkey", F.col("o_orderkey").alias("o1")), ("orders", "o_custkey", F.col("o_orderkey").alias("o2")))
    return join_many(a, b, "o_custkey").rows()


@workload(
    "wl_se3",
    "WITH e AS (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem) SELECT a.l_partkey, a.l_suppkey AS s1, b.l_suppkey AS s2 FROM e a JOIN e b ON a.l_partkey = b.l_partkey",
)
def se3(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("lineitem", "l_partkey", F.col("l_suppkey").alias("s1")), ("lineitem", "l_partkey", F.col("l_suppkey").alias("s2")), distinct=True)
    return join_many(a, b, "l_partkey").rows()


@workload(
    "wl_copurchase",
    "WITH e AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT a.l_orderkey, a.l_partkey AS p1, b.l_partkey AS p2 FROM e a JOIN e b ON a.l_orderkey = b.l_orderkey",
)
def copurchase(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("lineitem", "l_orderkey", F.col("l_partkey").alias("p1")), ("lineitem", "l_orderkey", F.col("l_partkey").alias("p2")), distinct=True)
    return join_many(a, b, "l_orderkey").rows()


@workload("wl_ratings", "SELECT a.user_id, a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id")
def ratings(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("events", "user_id", F.col("event_id").alias("e1")), ("events", "user_id", F.col("event_id").alias("e2")))
    return join_many(a, b, "user_id").rows()


@workload(
    "wl_links",
    "WITH e AS (SELECT DISTINCT user_id, event_type FROM events) SELECT a.user_id, a.event_type AS t1, b.event_type AS t2 FROM e a JOIN e b ON a.user_id = b.user_id",
)
def links(spark: SparkSession, d: str) -> DataFrame:
    a, b = _two(spark, d, ("events", "user_id", F.col("event_type").alias("t1")), ("events", "user_id", F.col("event_type").alias("t2")), distinct=True)
    return join_many(a, b, "user_id").rows()


@workload("wl_titles_fk", "SELECT doc_id, quality, toxic, n_chars, md5(text) AS text_md5 FROM labels JOIN documents USING (doc_id)")
def titles_fk(spark: SparkSession, d: str) -> DataFrame:
    docs, labels = _two(spark, d, ("documents", "doc_id", "n_chars", "text"), ("labels", "doc_id", "quality", "toxic"))
    return join_fk(docs, labels, "doc_id").rows().select("doc_id", "quality", "toxic", "n_chars", F.md5("text").alias("text_md5"))


CUT = "1998-03-15"
_H3 = f"""
SELECT l_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS o_orderdate,
       CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT))) AS DOUBLE) / 10000.0 AS revenue
FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey
WHERE c_mktsegment = 'BUILDING' AND o_orderdate < TIMESTAMP '{CUT}' AND l_shipdate > TIMESTAMP '{CUT}' GROUP BY ALL"""


def h3_chain(spark: SparkSession, d: str, reveal: str = "each") -> tuple[SteadyTable, Pipeline]:
    p = Pipeline(reveal)
    cut = F.to_timestamp_ntz(F.lit(CUT))
    customers = load(table(spark, d, "customer", F.col("c_custkey").alias("custkey"), "c_mktsegment"))
    orders = load(table(spark, d, "orders", "o_orderkey", F.col("o_custkey").alias("custkey"), "o_orderdate"))
    rate = 100 - F.round(F.col("l_discount") * 100).cast("long")
    lines = load(table(spark, d, "lineitem", F.col("l_orderkey").alias("o_orderkey"), "l_shipdate", (cents("l_extendedprice") * rate).alias("amount")))
    customers = p.filter(customers, F.col("c_mktsegment") == "BUILDING").select("custkey")
    orders = p.filter(orders, F.col("o_orderdate") < cut)
    lines = p.filter(lines, F.col("l_shipdate") > cut).select("o_orderkey", "amount")
    orders = p.join_fk(customers, orders, "custkey").select("o_orderkey", "o_orderdate")
    met = p.join_fk(orders, lines, "o_orderkey")
    return p.group(met, ["o_orderkey", "o_orderdate"], {"amount": ("sum", "amount")}), p


def _h3_rows(df: DataFrame) -> DataFrame:
    return df.select(F.col("o_orderkey").alias("l_orderkey"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("o_orderdate"), (F.col("amount").cast("double") / 10000.0).alias("revenue"))


@workload("wl_h3_full", _H3)
def h3_full(spark: SparkSession, d: str) -> DataFrame:
    return _h3_rows(h3_chain(spark, d)[0].rows())


@workload("wl_h3", f"SELECT * FROM ({_H3}) ORDER BY revenue DESC, l_orderkey LIMIT 10")
def h3(spark: SparkSession, d: str) -> DataFrame:
    groups, _ = h3_chain(spark, d)
    return _h3_rows(top(groups.with_columns(_least=-F.col("amount")), ["_least", "o_orderkey"], 10).rows())


@workload("wl_h3_hidden", _H3)
def h3_hidden(spark: SparkSession, d: str) -> DataFrame:
    """No intermediate size is published."""
    return _h3_rows(h3_chain(spark, d, "none")[0].rows())


@workload(
    "wl_h5",
    """SELECT n_name, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT))) AS DOUBLE) / 10000.0 AS revenue
FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey AND c_nationkey = s_nationkey
JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
WHERE r_name = 'ASIA' AND o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01' GROUP BY n_name""",
)
def h5(spark: SparkSession, d: str) -> DataFrame:
    p = Pipeline("each")
    at = lambda x: F.to_timestamp_ntz(F.lit(x))
    region = p.filter(load(table(spark, d, "region", F.col("r_regionkey").alias("regionkey"), "r_name")), F.col("r_name") == "ASIA").select("regionkey")
    nation = p.join_fk(region, load(table(spark, d, "nation", F.col("n_regionkey").alias("regionkey"), F.col("n_nationkey").alias("nationkey"), "n_name")), "regionkey").select("nationkey", "n_name")
    supplier = p.join_fk(nation, load(table(spark, d, "supplier", F.col("s_suppkey").alias("suppkey"), F.col("s_nationkey").alias("nationkey"))), "nationkey")
    customer = load(table(spark, d, "customer", F.col("c_custkey").alias("custkey"), F.col("c_nationkey").alias("nationkey")))
    # What has no partner is cut at once, its size published as every other size of this chain, so that later joins get fewer rows.
    met_only = lambda t: p.filter(t, F.col(REAL))
    customer = met_only(p.join_fk(nation, customer, "nationkey")).select("custkey", "nationkey")
    orders = load(table(spark, d, "orders", F.col("o_orderkey").alias("orderkey"), F.col("o_custkey").alias("custkey"), "o_orderdate"))
    orders = p.filter(orders, (F.col("o_orderdate") >= at("1996-01-01")) & (F.col("o_orderdate") < at("1997-01-01"))).select("orderkey", "custkey")
    orders = met_only(p.join_fk(customer, orders, "custkey")).select("orderkey", "nationkey")
    rate = 100 - F.round(F.col("l_discount") * 100).cast("long")
    lines = load(table(spark, d, "lineitem", F.col("l_orderkey").alias("orderkey"), F.col("l_suppkey").alias("suppkey"), (cents("l_extendedprice") * rate).alias("amount")))
    lines = met_only(p.join_fk(orders, lines, "orderkey")).select("suppkey", "nationkey", "amount")
    met = p.join_fk(supplier, lines, ["suppkey", "nationkey"])
    return p.group(met, ["n_name"], {"amount": ("sum", "amount")}).rows().select("n_name", (F.col("amount").cast("double") / 10000.0).alias("revenue"))


@workload(
    "wl_h6",
    """SELECT CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT) * CAST(round(l_discount * 100) AS BIGINT)) AS DOUBLE) / 10000.0 AS revenue FROM lineitem
WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01' AND CAST(round(l_discount * 100) AS BIGINT) BETWEEN 5 AND 7 AND l_quantity < 24""",
)
def h6(spark: SparkSession, d: str) -> DataFrame:
    at = lambda x: F.to_timestamp_ntz(F.lit(x))
    disc = F.round(F.col("l_discount") * 100).cast("long")
    lines = load(table(spark, d, "lineitem", "l_shipdate", "l_quantity", disc.alias("disc"), (cents("l_extendedprice") * disc).alias("amount")))
    p = Pipeline("each")
    kept = p.filter(lines, (F.col("l_shipdate") >= at("1996-01-01")) & (F.col("l_shipdate") < at("1997-01-01")) & F.col("disc").between(5, 7) & (F.col("l_quantity") < 24))
    return p.group(kept, [], {"amount": ("sum", "amount")}).rows().select((F.col("amount").cast("double") / 10000.0).alias("revenue"))


@workload("wl_b1", "SELECT p_partkey, p_retailprice FROM part WHERE p_retailprice > 910")
def b1(spark: SparkSession, d: str) -> DataFrame:
    return select_rows(load(table(spark, d, "part", "p_partkey", "p_retailprice")), F.col("p_retailprice") > 910).rows()


@workload("wl_b1_events", "SELECT event_id, value FROM events WHERE value > 300")
def b1_events(spark: SparkSession, d: str) -> DataFrame:
    return select_rows(load(table(spark, d, "events", "event_id", "value")), F.col("value") > 300).rows()


@workload("wl_b2", "SELECT substr(o_orderpriority, 1, 3) AS prefix, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS revenue_cents FROM orders GROUP BY 1")
def b2(spark: SparkSession, d: str) -> DataFrame:
    t = load(table(spark, d, "orders", F.substring("o_orderpriority", 1, 3).alias("prefix"), cents("o_totalprice").alias("c")))
    return group_agg(t, ["prefix"], {"revenue_cents": ("sum", "c")}).rows()


@workload("wl_b2_supp", "SELECT l_suppkey, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS revenue_cents FROM lineitem GROUP BY 1")
def b2_supp(spark: SparkSession, d: str) -> DataFrame:
    t = load(table(spark, d, "lineitem", "l_suppkey", cents("l_extendedprice").alias("c")))
    return group_agg(t, ["l_suppkey"], {"revenue_cents": ("sum", "c")}).rows()


@workload("wl_b2_pages", "SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, CAST(count(*) AS BIGINT) AS n, CAST(sum(length(html)) AS BIGINT) AS chars FROM pages GROUP BY 1")
def b2_pages(spark: SparkSession, d: str) -> DataFrame:
    t = load(table(spark, d, "pages", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.length("html").cast("long").alias("c")))
    return group_agg(t, ["host"], {"n": ("count", None), "chars": ("sum", "c")}).rows()


_B3 = """
SELECT l_suppkey, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS revenue_cents,
       CAST(sum(CAST(round(p_retailprice * 100) AS BIGINT)) AS DOUBLE) / count(*) AS avg_price_cents
FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1997-01-01' GROUP BY l_suppkey"""


def _b3(spark: SparkSession, d: str) -> SteadyTable:
    at = lambda x: F.to_timestamp_ntz(F.lit(x))
    p = Pipeline("each")
    visits = load(table(spark, d, "lineitem", F.col("l_partkey").alias("partkey"), "l_suppkey", "l_shipdate", cents("l_extendedprice").alias("c")))
    visits = p.filter(visits, (F.col("l_shipdate") >= at("1996-01-01")) & (F.col("l_shipdate") < at("1997-01-01"))).select("partkey", "l_suppkey", "c")
    parts = load(table(spark, d, "part", F.col("p_partkey").alias("partkey"), cents("p_retailprice").alias("price")))
    return p.group(p.join_fk(parts, visits, "partkey"), ["l_suppkey"], {"revenue_cents": ("sum", "c"), "avg_price_cents": ("avg", "price")})


@workload("wl_b3_full", _B3)
def b3_full(spark: SparkSession, d: str) -> DataFrame:
    return _b3(spark, d).rows()


@workload("wl_b3", f"SELECT * FROM ({_B3}) ORDER BY revenue_cents DESC, l_suppkey LIMIT 1")
def b3(spark: SparkSession, d: str) -> DataFrame:
    groups = _b3(spark, d)
    return top(groups.with_columns(_least=-F.col("revenue_cents")), ["_least", "l_suppkey"], 1).rows().drop("_least")


@workload("wl_point", "SELECT c_custkey, c_name FROM customer WHERE c_mktsegment = 'BUILDING'")
def point(spark: SparkSession, d: str) -> DataFrame:
    t = load(table(spark, d, "customer", "c_custkey", "c_name", "c_mktsegment"))
    return select_rows(t, F.col("c_mktsegment") == "BUILDING").rows().drop("c_mktsegment")


def synthetic_pair(spark: SparkSession, n: int, profile: str = "pairs") -> tuple[DataFrame, DataFrame]:
    """Two tables (key, rid) of n rows whose join has 2 n rows: 'pairs' has runs of 2 x 2 only; 'fours' has runs of 4 x 4 over half of each
    table and no match for the rest; 'tall' has one run of a x b with a * b = 2 n and no match for the rest. n is a power of two, 8 at least."""
    i = F.col("id")
    base = spark.range(n)
    if profile == "pairs":
        key = F.floor(i / 2)
        return tuple(base.select(key.alias("key"), i.alias(r)) for r in ("rid0", "rid1"))
    if profile == "fours":
        left = F.when(i < n // 2, F.floor(i / 4)).otherwise(i + n)
        right = F.when(i < n // 2, F.floor(i / 4)).otherwise(-i - 1)
    elif profile == "tall":
        a = 1 << ((2 * n).bit_length() - 1) // 2
        b = 2 * n // a
        left, right = F.when(i < a, F.lit(0)).otherwise(i + n), F.when(i < b, F.lit(0)).otherwise(-i - 1)
    else:
        raise ValueError(f"no such profile: {profile}")
    return base.select(left.cast("long").alias("key"), i.alias("rid0")), base.select(right.cast("long").alias("key"), i.alias("rid1"))
