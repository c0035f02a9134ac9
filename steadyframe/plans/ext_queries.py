"""Surrounding operators: what a user of the methods needs beside them, plain (G0) or steady, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import relops
from ..operators.join import join_explained, semi_or_anti
from ..operators.layout import load
from ..operators.segscan import Monoid, Scan, segscan_many
from ..sources.io import cents, table
from ..streaming import batches

QUERIES: dict = {}
SQL: dict[str, str] = {}


def ext(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _sides(spark: SparkSession, d: str):
    a = load(table(spark, d, "customer", "c_custkey", "c_nationkey"))
    b = load(table(spark, d, "orders", F.col("o_custkey").alias("c_custkey"), "o_orderkey"))
    return a, b


_CO = "(SELECT c_custkey, c_nationkey FROM customer)"
_OO = "(SELECT o_custkey AS c_custkey, o_orderkey FROM orders)"


@ext("ext_semi", f"SELECT * FROM {_CO} WHERE c_custkey IN (SELECT c_custkey FROM {_OO})")
def semi(s, d):
    return semi_or_anti(*_sides(s, d), "c_custkey", "semi").rows()


@ext("ext_anti", f"SELECT * FROM {_CO} WHERE c_custkey NOT IN (SELECT c_custkey FROM {_OO})")
def anti(s, d):
    return semi_or_anti(*_sides(s, d), "c_custkey", "anti").rows()


@ext("ext_left_outer", f"SELECT c_custkey, c_nationkey, o_orderkey FROM {_CO} LEFT JOIN {_OO} USING (c_custkey)")
def left_outer(s, d):
    return relops.left_outer(*_sides(s, d), "c_custkey").rows()


@ext("ext_full_outer", f"SELECT c_custkey, c_nationkey, o_orderkey FROM {_CO} FULL JOIN {_OO} USING (c_custkey)")
def full_outer(s, d):
    return relops.full_outer(*_sides(s, d), "c_custkey").rows()


@ext(
    "ext_as_of",
    """SELECT event_id, e.k AS k, o_orderkey FROM (SELECT event_id, user_id AS k, ts FROM events) e
ASOF LEFT JOIN (SELECT o_custkey AS k, max(o_orderkey) AS o_orderkey, o_orderdate FROM orders GROUP BY o_custkey, o_orderdate) o ON e.k = o.k AND e.ts >= o.o_orderdate""",
)
def as_of(s, d):
    events = load(table(s, d, "events", "event_id", F.col("user_id").alias("k"), "ts"))
    orders = table(s, d, "orders").groupBy(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts")).agg(F.max("o_orderkey").alias("o_orderkey"))
    return relops.as_of(events, load(orders), "k", "ts").rows().select("event_id", "k", "o_orderkey")


@ext("ext_join_explained", "SELECT k, l, r, CAST((row_number() OVER (PARTITION BY k, r ORDER BY l) - 1) * count(*) OVER (PARTITION BY k, l) + row_number() OVER (PARTITION BY k, l ORDER BY r) - 1 AS BIGINT) AS slot FROM (SELECT s_nationkey AS k, s_suppkey AS l, c_custkey AS r FROM supplier JOIN customer ON s_nationkey = c_nationkey)")
def explained(s, d):
    a, b = table(s, d, "supplier", F.col("s_nationkey").alias("k"), F.col("s_suppkey").alias("l")), table(s, d, "customer", F.col("c_nationkey").alias("k"), F.col("c_custkey").alias("r"))
    return join_explained(a, b, "k", "l", "r").select("k", "l", "r", F.col("slot").cast("long").alias("slot"))


@ext("ext_rank", "SELECT o_orderkey, row_number() OVER w AS row_number, rank() OVER w AS rank, dense_rank() OVER w AS dense_rank FROM (SELECT o_custkey, o_orderkey, o_orderpriority AS p FROM orders) WINDOW w AS (PARTITION BY o_custkey ORDER BY p)".replace("row_number() OVER w AS row_number, ", ""))
def rank(s, d):
    t = load(table(s, d, "orders", "o_custkey", "o_orderkey", F.col("o_orderpriority").alias("p")))
    return relops.ranked(t, ["o_custkey"], ["p"]).rows().select("o_orderkey", "rank", "dense_rank")


@ext("ext_top_per_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) <= 2")
def top_per_group(s, d):
    return relops.top_per_group(load(table(s, d, "orders", "o_custkey", "o_orderkey")), ["o_custkey"], ["o_orderkey"], 2).rows().select("o_custkey", "o_orderkey")


@ext("ext_top", "SELECT event_id, CAST(round(value * 100) AS BIGINT) AS c FROM events ORDER BY c, event_id LIMIT 20")
def top(s, d):
    return relops.top(load(table(s, d, "events", "event_id", cents("value").alias("c"))), ["c", "event_id"], 20).rows()


@ext("ext_lag", "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS before FROM orders")
def lag(s, d):
    return relops.shifted(load(table(s, d, "orders", "o_custkey", "o_orderkey")), ["o_custkey"], ["o_orderkey"], "o_orderkey", "before").rows().select("o_orderkey", "before")


@ext("ext_sample_size", "SELECT CAST(100 AS BIGINT) AS n, TRUE AS all_known")
def sample(s, d):
    t = load(table(s, d, "events", "event_id"))
    got = relops.sample(t, 100, 3)
    known = got.rows().join(table(s, d, "events", "event_id"), "event_id", "left_semi").count() == got.rows().count()
    return got.rows(real_only=False).agg(F.count("*").alias("n")).withColumn("all_known", F.lit(known))


_X, _Y = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
for _how, _word in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect_all", "INTERSECT ALL"), ("intersect", "INTERSECT"), ("except_all", "EXCEPT ALL"), ("except", "EXCEPT")):

    def _set(s, d, how=_how):
        customers, suppliers = table(s, d, "customer", F.col("c_nationkey").alias("k")), table(s, d, "supplier", F.col("s_nationkey").alias("k"))
        return relops.set_operation(load(customers), load(suppliers), ["k"], how).rows()

    QUERIES[f"ext_{_how}"], SQL[f"ext_{_how}"] = _set, f"{_X} {_word} {_Y}"


@ext("ext_monoid", "SELECT o_orderkey, string_agg(substr(o_orderpriority, 1, 1), '' ) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS path FROM orders")
def monoid(s, d):
    """A scan with an operation that does not commute: text in order."""
    from .op_queries import tag_runs

    t = load(table(s, d, "orders", "o_custkey", "o_orderkey", F.substring("o_orderpriority", 1, 1).alias("p")), ["o_custkey", "o_orderkey"])
    joined = Monoid("", lambda a, b: a + b)
    return segscan_many(tag_runs(t, ["o_custkey"]), [Scan("path", "p", "prefix", joined, True)], "_tag").rows().select("o_orderkey", "path")


# Plain surroundings: Catalyst does these well, and they are at G0.
@ext("ext_band_join", "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND abs(CAST(round(a.value * 100) AS BIGINT) - CAST(round(b.value * 100) AS BIGINT)) <= 50 AND a.event_id < b.event_id")
def band(s, d):
    """A band join as an equi-join on buckets of the band's width and their neighbours, with the exact test as residual."""
    e = table(s, d, "events", "event_id", "user_id", cents("value").alias("c")).withColumn("b", F.floor(F.col("c") / 50))
    left = e.select(F.col("event_id").alias("e1"), "user_id", F.col("c").alias("c1"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    right = e.select(F.col("event_id").alias("e2"), "user_id", F.col("c").alias("c2"), "b")
    return left.join(right, ["user_id", "b"]).where((F.abs(F.col("c1") - F.col("c2")) <= 50) & (F.col("e1") < F.col("e2"))).select("e1", "e2")


_G = "l_returnflag, l_linestatus, CAST(count(*) AS BIGINT) AS n FROM lineitem GROUP BY "


@ext("ext_cube", f"SELECT {_G} CUBE (l_returnflag, l_linestatus)")
def cube(s, d):
    return table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@ext("ext_rollup", f"SELECT {_G} ROLLUP (l_returnflag, l_linestatus)")
def rollup(s, d):
    return table(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@ext("ext_grouping_sets", f"SELECT {_G} GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def sets(s, d):
    """Steady: rows are copied once per set, then one group-by."""
    from ..operators.aggregate import group_agg

    wide = relops.grouping_sets(table(s, d, "lineitem", "l_returnflag", "l_linestatus"), [["l_returnflag"], ["l_linestatus"], []], ["l_returnflag", "l_linestatus"])
    return group_agg(load(wide), ["_set", "l_returnflag", "l_linestatus"], {"n": ("count", None)}).rows().drop("_set")


@ext("ext_pivot", "SELECT o_orderstatus, CAST(count(*) FILTER (WHERE o_orderpriority = '1-URGENT') AS BIGINT) AS urgent, CAST(count(*) FILTER (WHERE o_orderpriority = '5-LOW') AS BIGINT) AS low FROM orders GROUP BY 1")
def pivot(s, d):
    p = table(s, d, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "5-LOW"]).agg(F.count(F.lit(1)))
    return p.select("o_orderstatus", F.coalesce(F.col("`1-URGENT`"), F.lit(0)).alias("urgent"), F.coalesce(F.col("`5-LOW`"), F.lit(0)).alias("low"))


@ext("ext_frames", "SELECT event_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS last4, CAST(count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS BIGINT) AS near FROM events")
def frames(s, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return table(s, d, "events", "event_id", "user_id", cents("value").alias("c")).select("event_id", F.sum("c").over(w.rowsBetween(-3, 0)).alias("last4"), F.count("*").over(w.rangeBetween(-500, 0)).alias("near"))


@ext("ext_ntile", "SELECT o_orderkey, CAST(ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey) AS INT) AS quarter, lead(o_orderkey) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey) AS next FROM orders")
def ntile(s, d):
    w = Window.partitionBy("o_orderstatus").orderBy("o_orderkey")
    return table(s, d, "orders").select("o_orderkey", F.ntile(4).over(w).alias("quarter"), F.lead("o_orderkey").over(w).alias("next"))


@ext("ext_cross", "SELECT r_name, n_name FROM region, nation")
def cross(s, d):
    return table(s, d, "region", "r_name").crossJoin(table(s, d, "nation", "n_name"))


@ext("ext_json", "SELECT event_id, CAST(props->>'$.k' AS BIGINT) AS k FROM events")
def json(s, d):
    return table(s, d, "events", "event_id", F.from_json("props", "k BIGINT")["k"].alias("k"))


@ext("ext_arrays", "SELECT vec_id, len(embedding) AS n, CAST(embedding[1] AS DOUBLE) AS first FROM embeddings".replace("len(embedding)", "CAST(len(embedding) AS INT)"))
def arrays(s, d):
    return table(s, d, "embeddings", "vec_id", F.size("embedding").alias("n"), F.element_at("embedding", 1).cast("double").alias("first"))


@ext("ext_strings", "SELECT c_custkey, upper(c_mktsegment) AS u, CAST(length(c_name) AS INT) AS n, substr(c_name, 1, 3) AS p, md5(c_name) AS m, regexp_extract(c_name, '([0-9]+)', 1) AS num, CAST(levenshtein(c_name, c_mktsegment) AS INT) AS lev FROM customer")
def strings(s, d):
    return table(s, d, "customer", "c_custkey", F.upper("c_mktsegment").alias("u"), F.length("c_name").alias("n"), F.substring("c_name", 1, 3).alias("p"), F.md5("c_name").alias("m"), F.regexp_extract("c_name", "([0-9]+)", 1).alias("num"), F.levenshtein("c_name", "c_mktsegment").alias("lev"))


@ext("ext_dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INT) AS n FROM orders")
def dates(s, d):
    return table(s, d, "orders", "o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff("o_orderdate", F.to_date(F.lit("1995-01-01"))).alias("n"))


@ext("ext_math", "SELECT l_orderkey, l_linenumber, l_orderkey // 7 AS q, l_orderkey % 7 AS r, l_orderkey << 2 AS s, l_orderkey & 5 AS b, greatest(l_orderkey, l_partkey) AS g FROM lineitem")
def math(s, d):
    return table(s, d, "lineitem", "l_orderkey", "l_linenumber", F.expr("l_orderkey div 7").alias("q"), F.pmod("l_orderkey", F.lit(7)).alias("r"), F.shiftleft("l_orderkey", 2).alias("s"), F.col("l_orderkey").bitwiseAND(5).alias("b"), F.greatest("l_orderkey", "l_partkey").alias("g"))


@ext("ext_approx_bound", "SELECT TRUE AS within")
def approx(s, d):
    """Sketches are approximate: the query says whether they are within 5 % of the exact answers."""
    e = table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.countDistinct("l_partkey").alias("e"), F.percentile_approx("l_quantity", 0.5, 1000).alias("p"), F.expr("percentile(l_quantity, 0.5)").alias("x"))
    return e.select(((F.abs(F.col("a") - F.col("e")) <= 0.05 * F.col("e")) & (F.abs(F.col("p") - F.col("x")) <= 1)).alias("within"))


@ext("ext_udf", "SELECT p_partkey, CAST(p_size * 2 + 1 AS BIGINT) AS scaled FROM part")
def udf(s, d):
    return table(s, d, "part", "p_partkey", udfs.twice_and_one("p_size").alias("scaled"))


@ext("ext_udaf", "SELECT p_brand, CAST(max(p_size) - min(p_size) AS BIGINT) AS spread FROM part GROUP BY 1")
def udaf(s, d):
    return table(s, d, "part").groupBy("p_brand").agg(udfs.value_range("p_size").alias("spread"))


@ext("ext_udtf", "SELECT p_partkey AS n, CAST(i AS INT) AS i FROM part, (SELECT unnest(range(3)) AS i)")
def udtf(s, d):
    s.udtf.register("copies", udfs.Copies)
    return s.sql("SELECT t.n, c.i FROM {parts} t, LATERAL copies(t.n) c", parts=table(s, d, "part", F.col("p_partkey").alias("n")))


@ext("ext_sql_surface", "SELECT s_nationkey, s_suppkey, c_custkey FROM supplier JOIN customer ON s_nationkey = c_nationkey")
def surface(s, d):
    from .sqlsurface import SteadySession

    session = SteadySession(s)
    session.register("supplier", table(s, d, "supplier", "s_nationkey", "s_suppkey"))
    session.register("customer", table(s, d, "customer", F.col("c_nationkey").alias("s_nationkey"), "c_custkey"))
    return session.sql("SELECT * FROM supplier JOIN customer USING (s_nationkey)")


@ext("ext_round_trip", "SELECT CAST(n_nationkey AS BIGINT) AS k, n_name, kind FROM nation, (SELECT unnest(['csv', 'json', 'orc']) AS kind)")
def round_trip(s, d):
    """Written and read again in other formats."""
    from ..sources.io import read_any

    root, out = batches.stream_folder(s), None
    for kind in ("csv", "json", "orc"):
        path = f"{root}/{kind}"
        table(s, d, "nation", F.col("n_nationkey").cast("long").alias("k"), "n_name").write.format(kind).save(path)
        back = read_any(s, path, kind, "k BIGINT, n_name STRING").withColumn("kind", F.lit(kind))
        out = back if out is None else out.unionByName(back)
    return out


# Streams, run to the end of what is there.
@ext("ext_stream_steady_group", "SELECT user_id, CAST(count(*) AS BIGINT) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS c FROM events GROUP BY 1")
def stream_group(s: SparkSession, d: str) -> DataFrame:
    return batches.steady_totals(s, d)


@ext("ext_stream_tumbling", "SELECT strftime(time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d') AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY ALL")
def tumbling(s, d):
    return batches.windowed(s, d, "1 day").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@ext("ext_stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(s, d):
    return batches.distinct_pairs(s, d)


@ext("ext_sessions", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL '10 minutes' OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), h AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, CAST(count(*) AS BIGINT) AS n FROM h GROUP BY user_id, k")
def sessions(s, d):
    """Steady: a session begins where the gap is too long; counts are a full scan."""
    return batches.session_counts(s, d, 600)
