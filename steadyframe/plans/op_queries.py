"""One query per operator, variant, baseline and measure, each with its SQL twin."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.util import inheritable_thread_target

from ..functions import nets
from ..functions.padding import pad_ratio, published_size
from ..operators import baselines, oram
from ..operators.aggregate import group_agg
from ..operators.compaction import compact
from ..operators.expansion import expand_rows, spread, spread_plan
from ..operators.filters import select_rows
from ..operators.join import aligned_slot, join_fk, join_many
from ..operators.layout import POS, SteadyTable, Trace, load
from ..operators.segscan import LINEAR_ROWS, Scan, duplicate, segscan, segscan_many, tag_runs
from ..operators.shuffling import apply_permutation, blind_shuffle, prepare_permutation
from ..operators.sorting import fixed_sort
from ..sources.io import cents, table
from . import costs, simulate

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None, f) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


# Scans: orders in segments of one customer, in order of key.
_CENTS = "CAST(round(o_totalprice * 100) AS BIGINT)"


def _orders(spark: SparkSession, d: str) -> SteadyTable:
    t = load(table(spark, d, "orders", "o_custkey", "o_orderkey", cents("o_totalprice").alias("c")), ["o_custkey", "o_orderkey"])
    return tag_runs(t, ["o_custkey"])


def _scan(kind: str, op: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        t = segscan_many(_orders(spark, d), [Scan("scan", "c", kind, op), Scan("scan_self", "c", kind, op, True)], "_tag")
        return t.rows().select("o_orderkey", "scan", "scan_self")

    return run


def _scan_sql(kind: str, op: str) -> str:
    lo = {"prefix": "UNBOUNDED PRECEDING AND {}", "suffix": "{} AND UNBOUNDED FOLLOWING", "full": "UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"}[kind]
    bare = lo.format({"prefix": "1 PRECEDING", "suffix": "1 FOLLOWING", "full": ""}[kind])
    own = lo.format("CURRENT ROW")
    value = {"sum": f"coalesce(sum({_CENTS})", "count": "coalesce(count(*)", "min": f"coalesce(min({_CENTS})", "max": f"coalesce(max({_CENTS})"}[op]
    last = "0" if op in ("sum", "count") else "NULL"
    over = "OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN {})"
    return f"SELECT o_orderkey, CAST({value} {over.format(bare)}, {last}) AS BIGINT) AS scan, CAST({value} {over.format(own)}, {last}) AS BIGINT) AS scan_self FROM orders"


for _kind in ("prefix", "suffix", "full"):
    for _op in ("sum", "count", "min", "max"):
        add(f"op_segscan_{_kind}_{_op}", _scan_sql(_kind, _op), _scan(_kind, _op))

add(
    "op_segscan_dup", "SELECT o_orderkey, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS head FROM orders",
    lambda s, d: duplicate(_orders(s, d), {"head": "o_orderkey"}, "_tag").rows().select("o_orderkey", "head"),
)
for _method in ("native", "linear"):
    add(
        f"op_segscan_{_method}", f"SELECT o_orderkey, CAST(coalesce(sum({_CENTS}) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS scan FROM orders",
        lambda s, d, m=_method: segscan(_orders(s, d), "c", "_tag", method=m).rows().select("o_orderkey", "scan"),
    )
add(
    "op_prefix_global", "SELECT event_id, CAST(coalesce(sum(CAST(round(value * 100) AS BIGINT)) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before FROM events",
    lambda s, d: segscan(load(table(s, d, "events", "event_id", cents("value").alias("c")), ["event_id"]), "c", None, out="before").rows().select("event_id", "before"),
)

# Compaction of purchases.
def _purchase():
    return F.col("event_type") == "purchase"


def _events(spark: SparkSession, d: str, **how) -> SteadyTable:
    return load(table(spark, d, "events", "event_id", "event_type", "value"), ["event_id"], **how)


def _compacted(spark: SparkSession, d: str, method: str, level: str = "G1") -> DataFrame:
    t = _events(spark, d)
    t = t.with_columns(is_purchase=_purchase()).select("event_id", "is_purchase")
    out, n = compact(t, F.col("is_purchase"), method=method, level=level)
    return out.df.where((F.col(POS) < n) & F.col("is_purchase")).select(F.col(POS).alias("new_pos"), "event_id")


_COMPACT = "SELECT row_number() OVER (ORDER BY event_id) - 1 AS new_pos, event_id FROM events WHERE event_type = 'purchase'"
for _method in ("network", "sort", "native"):
    add(f"op_compact_{_method}", _COMPACT, lambda s, d, m=_method: _compacted(s, d, m))
add("op_compact_g2", _COMPACT, lambda s, d: _compacted(s, d, "network", "G2"))


def _offset(spark: SparkSession, d: str) -> DataFrame:
    out, _ = compact(_events(spark, d, blocks=4), _purchase(), offset=17)
    return out.df.where(_purchase()).select(F.col(POS).alias("new_pos"), "event_id")


_PADDED = "(SELECT 4 * greatest(32, CAST(pow(2, ceil(log2(count(*) / 4.0))) AS BIGINT)) FROM events)"
add("op_compact_offset", f"SELECT (17 + row_number() OVER (ORDER BY event_id) - 1) % {_PADDED} AS new_pos, event_id FROM events WHERE event_type = 'purchase'", _offset)
add(
    "op_compact_back", "SELECT event_id FROM events WHERE event_type = 'purchase'",
    lambda s, d: (lambda t: (lambda out, n: out.df.where((F.col(POS) >= n) & _purchase()).select("event_id"))(*compact(t, _purchase(), side="back")))(_events(s, d)),
)


# Expansion of customers by their orders.
def _customers(spark: SparkSession, d: str) -> SteadyTable:
    m = table(spark, d, "orders", F.col("o_custkey").alias("c_custkey")).groupBy("c_custkey").count().withColumnRenamed("count", "m")
    return load(table(spark, d, "customer", "c_custkey").join(m, "c_custkey", "left").select("c_custkey", F.coalesce("m", F.lit(0)).cast("long").alias("m")), ["c_custkey"])


_M = "SELECT o_custkey AS c_custkey, count(*) AS m FROM orders GROUP BY 1"
_STARTS = f"SELECT c_custkey, CAST(sum(m) OVER (ORDER BY c_custkey) - m AS BIGINT) AS slot FROM ({_M})"
_FILL = f"SELECT CAST(s + i AS BIGINT) AS slot, c_custkey FROM (SELECT c_custkey, s, unnest(range(m)) AS i FROM (SELECT c_custkey, m, sum(m) OVER (ORDER BY c_custkey) - m AS s FROM ({_M})))"
for _method in ("network", "stride", "native"):
    _name = "" if _method == "network" else f"_{_method}"
    add(f"op_spread{_name}", _STARTS, lambda s, d, m=_method: (lambda t: t.df.where("_real").select("c_custkey", F.col(POS).alias("slot")))(spread(_customers(s, d), "m", method=m)))
    add(f"op_spread_fill{_name}", _FILL, lambda s, d, m=_method: (lambda t: t.df.where("_real").select(F.col(POS).alias("slot"), "c_custkey"))(expand_rows(_customers(s, d), "m", method=m)))



def _spread_any(spark: SparkSession, d: str) -> DataFrame:
    """The network of any length, over all customers as one array of as many slots as there are orders: no padding to a power of two."""
    planned, total = spread_plan(load(table(spark, d, "customer", "c_custkey").join(table(spark, d, "orders", F.col("o_custkey").alias("c_custkey")).groupBy("c_custkey").agg(F.count("*").alias("m")), "c_custkey"), ["c_custkey"]), "m")

    def run(batches):
        found = pa.Table.from_batches(list(batches))
        key, dest = found.column("c_custkey").to_numpy(), found.column("_dest").to_numpy()
        order = np.argsort(dest)
        size = max(total, len(key))
        cols = [np.concatenate([key[order], np.full(size - len(key), -1)])]
        real = np.arange(size) < len(key)
        (out,) = nets.spread_any(cols, np.concatenate([dest[order], np.zeros(size - len(key), dtype=np.int64)]), real)
        at = np.flatnonzero(out >= 0)
        yield pa.RecordBatch.from_arrays([pa.array(out[at], pa.int64()), pa.array(at, pa.int64())], names=["c_custkey", "slot"])

    if total > LINEAR_ROWS:
        raise ValueError("the unpadded form takes one task and is refused for tables of this size")
    return planned.rows().select("c_custkey", "_dest").repartitionById(1, F.lit(0)).mapInArrow(run, "c_custkey long, slot long")


add("op_spread_any", _STARTS, _spread_any)

# Sorts and shuffles.
_FIVE = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "c"]
_SORTED = "SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, c) - 1 AS pos, * FROM (SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(round(l_extendedprice * 100) AS BIGINT) AS c FROM lineitem)"


def _sort(method: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        t = load(table(spark, d, "lineitem", *_FIVE[:4], cents("l_extendedprice").alias("c")))
        return fixed_sort(t, _FIVE, method).rows(real_only=False).select(F.col(POS).alias("pos"), *_FIVE)

    return run


for _method in ("columns", "bitonic", "bitonic_striped", "bins", "native"):
    add(f"op_sort_{_method}", _SORTED, _sort(_method))


add("op_sort_g2", _SORTED, lambda s, d: fixed_sort(load(table(s, d, "lineitem", *_FIVE[:4], cents("l_extendedprice").alias("c"))), _FIVE, level="G2").rows(real_only=False).select(F.col(POS).alias("pos"), *_FIVE))


def _shuffle(method: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        t = load(table(spark, d, "events", "event_id"))
        out = apply_permutation(t, prepare_permutation(t)) if method == "offline" else blind_shuffle(t, method=method)
        seen = out.df.agg(F.countDistinct(POS).alias("places"), F.max(POS).alias("last")).first()
        whole = seen["places"] == t.size and seen["last"] == t.size - 1
        return out.df.where("_real").select("event_id", F.lit(whole).alias("is_permutation"))

    return run


for _method in ("bins", "labels", "native", "offline"):
    add(f"op_shuffle_{_method}", "SELECT event_id, TRUE AS is_permutation FROM events", _shuffle(_method))


# Joins.
#: Copies of a run that one row unfolds to.
SLOT_CHUNK = 1 << 16


def _slots(spark: SparkSession, d: str) -> DataFrame:
    a = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count("*").alias("a"))
    b = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count("*").alias("b"))
    runs = load(a.join(b, "nation").select("nation", "a", "b", (F.col("a") * F.col("b")).alias("m")), ["nation"])
    # In chunks, so that no row holds all copies of a run and a large run is shared by many tasks.
    full = segscan(runs, "m", None, out="g").rows()
    chunks = full.select("nation", "a", "b", "g", "m", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("m") - 1) / SLOT_CHUNK))).alias("c"))
    own = chunks.repartition(spark.sparkContext.defaultParallelism, "nation", "c").select("nation", "a", "b", "g", F.explode(F.sequence(F.col("c") * SLOT_CHUNK, F.least(F.col("m"), (F.col("c") + 1) * SLOT_CHUNK) - 1)).alias("p"))
    return own.select("nation", "p", aligned_slot(F.col("a"), F.col("b"), F.col("p"), F.col("g")).alias("slot"))


add(
    "op_aligned_slot",
    """WITH r AS (SELECT nation, a, b, CAST(sum(a * b) OVER (ORDER BY nation) - a * b AS BIGINT) AS g FROM (SELECT s_nationkey AS nation, count(*) AS a FROM supplier GROUP BY 1) JOIN
(SELECT c_nationkey AS nation, count(*) AS b FROM customer GROUP BY 1) USING (nation)) SELECT nation, p, CAST(g + (p % a) * b + p // a AS BIGINT) AS slot FROM (SELECT *, unnest(range(a * b)) AS p FROM r)""",
    _slots,
)


def _pair(spark: SparkSession, d: str) -> tuple[SteadyTable, SteadyTable]:
    return load(table(spark, d, "supplier", "s_nationkey", "s_suppkey")), load(table(spark, d, "customer", F.col("c_nationkey").alias("s_nationkey"), "c_custkey"))


_W1 = "SELECT s_nationkey, s_suppkey, c_custkey FROM supplier JOIN customer ON s_nationkey = c_nationkey"


def _padded_join(spark: SparkSession, d: str, pad) -> DataFrame:
    out = join_many(*_pair(spark, d), "s_nationkey", pad=pad)
    return out.rows().withColumn("published", F.lit(out.n).cast("long"))


add("op_join_many", _W1, lambda s, d: join_many(*_pair(s, d), "s_nationkey").rows())
add("op_join_many_pow2", f"WITH j AS ({_W1}) SELECT *, (SELECT CAST(pow(2, ceil(log2(count(*)))) AS BIGINT) FROM j) AS published FROM j", lambda s, d: _padded_join(s, d, ("pow", 2)))
add("op_join_many_worst", f"SELECT *, (SELECT count(*) FROM supplier, customer) AS published FROM ({_W1})", lambda s, d: _padded_join(s, d, "worst"))
add("op_join_many_g2", _W1, lambda s, d: join_many(*_pair(s, d), "s_nationkey", level="G2").rows())


def _lines_orders(spark: SparkSession, d: str, where: str | None = None) -> tuple[SteadyTable, SteadyTable]:
    orders = load(table(spark, d, "orders", "o_orderkey", "o_totalprice", "o_orderpriority"))
    if where:
        orders = select_rows(orders, F.expr(where), truncate=False)
    return orders.select("o_orderkey", "o_totalprice"), load(table(spark, d, "lineitem", F.col("l_orderkey").alias("o_orderkey"), "l_partkey"))


_FK = "SELECT o_orderkey, l_partkey, o_totalprice FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
add("op_join_fk", _FK, lambda s, d: join_fk(*_lines_orders(s, d), "o_orderkey", validate="check").rows())


def _fk_g2(spark: SparkSession, d: str) -> DataFrame:
    orders = load(table(spark, d, "orders", "o_orderkey", "o_totalprice"))
    return join_fk(orders, load(table(spark, d, "lineitem", F.col("l_orderkey").alias("o_orderkey"), "l_partkey")), "o_orderkey", level="G2").rows()


add("op_join_fk_g2", _FK, _fk_g2)


def _fk_filtered(spark: SparkSession, d: str) -> DataFrame:
    out = join_fk(*_lines_orders(spark, d, "o_orderpriority = '1-URGENT'"), "o_orderkey")
    return out.rows().withColumn("table_size", F.lit(out.n).cast("long"))


add("op_join_fk_after_filter", f"SELECT *, (SELECT count(*) FROM lineitem) AS table_size FROM ({_FK} WHERE o_orderpriority = '1-URGENT')", _fk_filtered)

# Filters.
_HIGH = "SELECT event_id, value FROM events WHERE value > 300"
for _method in ("compact", "shuffle", "sort"):
    add(f"op_filter_{_method}", _HIGH, lambda s, d, m=_method: select_rows(_events(s, d), F.col("value") > 300, method=m).rows().select("event_id", "value"))
add("op_filter_g2", _HIGH, lambda s, d: select_rows(_events(s, d).select("event_id", "value"), F.col("value") > 300, level="G2").rows())
add(
    "op_filter_offline", _HIGH,
    lambda s, d: (lambda t: select_rows(t, F.col("value") > 300, method="shuffle", permutation=prepare_permutation(t)).rows().select("event_id", "value"))(_events(s, d)),
)
add(
    "op_filter_keep_size", "SELECT count(*) AS n, count(*) FILTER (WHERE value > 300) AS n_real FROM events",
    lambda s, d: (lambda t: t.rows(real_only=False).agg(F.count("*").alias("n"), F.count(F.when(F.col("_real"), 1)).alias("n_real")))(select_rows(_events(s, d), F.col("value") > 300, truncate=False)),
)
add(
    "op_filter_padded", "SELECT CAST(pow(2, ceil(log2(count(*)))) AS BIGINT) AS published, count(*) AS n_real FROM events WHERE value > 100",
    lambda s, d: (lambda t: t.rows(real_only=False).agg(F.count("*").alias("published"), F.count(F.when(F.col("_real"), 1)).alias("n_real")))(select_rows(_events(s, d), F.col("value") > 100, pad=("pow", 2))),
)


# Group-by.
def _lines(spark: SparkSession, d: str, **how) -> SteadyTable:
    return load(table(spark, d, "lineitem", "l_suppkey", "l_partkey", cents("l_extendedprice").alias("c")), **how)


_C = "CAST(round(l_extendedprice * 100) AS BIGINT)"
for _name, _fn, _col, _expr in (
    ("sum", "sum", "c", f"CAST(sum({_C}) AS BIGINT)"), ("count", "count", None, "count(*)"), ("min", "min", "c", f"min({_C})"), ("max", "max", "c", f"max({_C})"),
    ("avg", "avg", "c", f"CAST(sum({_C}) AS DOUBLE) / count(*)"), ("count_distinct", "count_distinct", "l_partkey", "count(DISTINCT l_partkey)"),
):
    add(f"op_group_{_name}", f"SELECT l_suppkey, {_expr} AS v FROM lineitem GROUP BY 1", lambda s, d, f=_fn, c=_col: group_agg(_lines(s, d), ["l_suppkey"], {"v": (f, c)}).rows())
add("op_group_distinct", "SELECT DISTINCT l_suppkey FROM lineitem", lambda s, d: group_agg(_lines(s, d), ["l_suppkey"], {}).rows())
_SUM = f"SELECT l_suppkey, CAST(sum({_C}) AS BIGINT) AS v FROM lineitem GROUP BY 1"
add("op_group_shuffle", _SUM, lambda s, d: group_agg(_lines(s, d), ["l_suppkey"], {"v": ("sum", "c")}, final="shuffle").rows())
add("op_group_g2", _SUM, lambda s, d: group_agg(_lines(s, d), ["l_suppkey"], {"v": ("sum", "c")}, level="G2").rows())
add("op_group_presorted", _SUM, lambda s, d: group_agg(_lines(s, d, order_by=["l_suppkey"]), ["l_suppkey"], {"v": ("sum", "c")}, presorted=True).rows())
add(
    "op_group_keep_size", "SELECT count(*) AS n, count(DISTINCT l_suppkey) AS n_real FROM lineitem",
    lambda s, d: (lambda t: t.rows(real_only=False).agg(F.count("*").alias("n"), F.count(F.when(F.col("_real"), 1)).alias("n_real")))(group_agg(_lines(s, d), ["l_suppkey"], {"v": ("sum", "c")}, truncate=False)),
)
add("op_global_agg", f"SELECT CAST(sum({_C}) AS BIGINT) AS v, count(*) AS n FROM lineitem", lambda s, d: group_agg(_lines(s, d), [], {"v": ("sum", "c"), "n": ("count", None)}).rows())

# Baselines.
add("base_sx_join", _W1, lambda s, d: baselines.sx_join(*_pair(s, d), "s_nationkey").rows())
add("base_sx_safe_join", _W1, lambda s, d: baselines.sx_join(*_pair(s, d), "s_nationkey", moves="masked").rows())
add("base_ss_filter", _HIGH, lambda s, d: baselines.ss_filter(_events(s, d), F.col("value") > 300).rows().select("event_id", "value"))
add("base_ss_group", _SUM, lambda s, d: baselines.ss_group(_lines(s, d), ["l_suppkey"], "v", "sum", "c").rows())
add("base_ss_fk_join", _FK, lambda s, d: baselines.ss_fk_join(*_lines_orders(s, d), "o_orderkey").rows())


def _index_join(spark: SparkSession, d: str, kind: str) -> DataFrame:
    if kind == "join":
        rows, n = oram.oi_join_spread(table(spark, d, "supplier", "s_nationkey", "s_suppkey"), table(spark, d, "customer", F.col("c_nationkey").alias("s_nationkey"), "c_custkey"), "s_nationkey")
        return rows.withColumn("accesses", F.lit(n).cast("long"))
    if kind == "fk":
        rows, n = oram.oi_fk_join(table(spark, d, "nation", "n_nationkey", "n_name"), table(spark, d, "supplier", F.col("s_nationkey").alias("n_nationkey"), "s_suppkey"), "n_nationkey")
        return spark.createDataFrame([(b[1], a[1], n) for a, b in rows], "s_suppkey long, n_name string, accesses long")
    rows, n = oram.oi_filter(table(spark, d, "customer", "c_custkey", "c_mktsegment"), "c_mktsegment", "BUILDING")
    return spark.createDataFrame([(r[0], n) for r in rows], "c_custkey long, accesses long")


add("base_oi_join", f"WITH j AS ({_W1}) SELECT *, (SELECT count(*) FROM j) + (SELECT count(*) FROM customer) AS accesses FROM j", lambda s, d: _index_join(s, d, "join"))
add("base_oi_fk_join", "SELECT s_suppkey, n_name, (SELECT count(*) FROM supplier) AS accesses FROM supplier JOIN nation ON s_nationkey = n_nationkey", lambda s, d: _index_join(s, d, "fk"))
_SEG = "FROM customer WHERE c_mktsegment = 'BUILDING'"
add("base_oi_filter", f"SELECT c_custkey, (SELECT count(*) + 1 {_SEG}) AS accesses {_SEG}", lambda s, d: _index_join(s, d, "filter"))
add(
    "base_all_pairs", "SELECT r_name, n_name FROM region JOIN nation ON r_regionkey = n_regionkey",
    lambda s, d: baselines.all_pairs_join(table(s, d, "region"), table(s, d, "nation"), "r_regionkey", "n_regionkey").where("real").select("r_name", "n_name"),
)
add("base_native_join", _W1, lambda s, d: table(s, d, "supplier").join(table(s, d, "customer"), F.col("s_nationkey") == F.col("c_nationkey")).select("s_nationkey", "s_suppkey", "c_custkey"))
add("base_native_filter", _HIGH, lambda s, d: table(s, d, "events").where("value > 300").select("event_id", "value"))
add("base_native_group", _SUM, lambda s, d: table(s, d, "lineitem", "l_suppkey", cents("l_extendedprice").alias("c")).groupBy("l_suppkey").agg(F.sum("c").alias("v")))

# Measures.
_LENGTHS = """SELECT DISTINCT k, CAST(1 AS BIGINT) << k AS n FROM (SELECT greatest(2, CAST(ceil(log2(m)) AS BIGINT)) AS k FROM (SELECT count(*) AS m FROM lineitem
UNION ALL SELECT count(*) FROM lineitem GROUP BY l_suppkey UNION ALL SELECT count(*) FROM lineitem GROUP BY l_partkey UNION ALL SELECT count(*) FROM lineitem GROUP BY l_orderkey))"""


def _lengths(spark: SparkSession, d: str) -> DataFrame:
    """The lengths that networks have over lineitem and over its groups: the least powers of two, 4 at least, that are no less than their row counts."""
    by = [table(spark, d, "lineitem", c).groupBy(c).agg(F.count("*").alias("m")).select("m") for c in ("l_suppkey", "l_partkey", "l_orderkey")]
    every = by[0].agg(F.sum("m").alias("m"))
    for x in by:
        every = every.unionByName(x)
    k = F.greatest(F.lit(2), F.length(F.bin(F.col("m") - 1))).cast("long")
    return every.select(k.alias("k")).distinct().withColumn("n", F.expr("shiftleft(1L, CAST(k AS INT))"))


add(
    "measure_network_counts",
    f"SELECT n, CAST(n * k * (k + 1) // 4 AS BIGINT) AS bitonic, CAST(n * k // 2 AS BIGINT) AS compaction, CAST(n * k // 2 AS BIGINT) AS spread, CAST(2 * (n - 1) AS BIGINT) AS tree_visits FROM ({_LENGTHS})",
    lambda s, d: costs.network_counts_frame(_lengths(s, d)),
)


#: Operators that run side by side: their stages have few tasks each, and much of a run is the driver's time between stages.
RUNS_AT_ONCE = 4


def _side_by_side(spark: SparkSession, runs: dict) -> dict:
    """What each function gives, a few of them at a time, in the order given."""
    with ThreadPoolExecutor(RUNS_AT_ONCE) as pool:
        found = {name: pool.submit(inheritable_thread_target(spark)(run)) for name, run in runs.items()}
        return {name: f.result() for name, f in found.items()}


def _runs(spark: SparkSession, d: str) -> dict[str, tuple[SteadyTable, int, str]]:
    """Every operator run once over the tables: what came out, how many rows went in, and its padding. Each has a trace of its own."""

    def own(t: SteadyTable) -> SteadyTable:
        return replace(t, trace=Trace())

    def pair(a: SteadyTable, b: SteadyTable) -> tuple[SteadyTable, SteadyTable]:
        trace = Trace()
        return replace(a, trace=trace), replace(b, trace=trace)

    many, fk, events, lines = _side_by_side(spark, {"many": lambda: _pair(spark, d), "fk": lambda: _lines_orders(spark, d), "events": lambda: _events(spark, d), "lines": lambda: _lines(spark, d)}).values()
    high, total = F.col("value") > 300, {"v": ("sum", "c")}
    n_many, n_fk = sum(t.n for t in many), sum(t.n for t in fk)
    runs = {
        "join_many": (lambda: join_many(*pair(*many), "s_nationkey", expand="network"), n_many, "exact"),
        "join_many_pow2": (lambda: join_many(*pair(*many), "s_nationkey", pad=("pow", 2), expand="network"), n_many, "pow2"),
        "sx_join": (lambda: baselines.sx_join(*pair(*many), "s_nationkey", "masked"), n_many, "exact"), "join_fk": (lambda: join_fk(*pair(*fk), "o_orderkey", method="network"), n_fk, "exact"),
        "ss_fk_join": (lambda: baselines.ss_fk_join(*pair(*fk), "o_orderkey"), n_fk, "exact"), "filter": (lambda: select_rows(own(events), high), events.n, "exact"),
        "filter_keep_size": (lambda: select_rows(own(events), high, truncate=False), events.n, "none"), "ss_filter": (lambda: baselines.ss_filter(own(events), high), events.n, "exact"),
        "group": (lambda: group_agg(own(lines), ["l_suppkey"], total), lines.n, "exact"), "group_keep_size": (lambda: group_agg(own(lines), ["l_suppkey"], total, truncate=False), lines.n, "none"),
        "group_presorted": (lambda: group_agg(own(lines), ["l_suppkey"], total, presorted=True, truncate=False), lines.n, "none"), "ss_group": (lambda: baselines.ss_group(own(lines), ["l_suppkey"], "v", "sum", "c"), lines.n, "exact"),
    }
    done = _side_by_side(spark, {name: run for name, (run, _, _) in runs.items()})
    return {name: (done[name], n, pad) for name, (_, n, pad) in runs.items()}


def _measured(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for operator, (out, n, pad) in _runs(spark, d).items():
        d_out = out.published[-1][1]
        width = sum({"int": 4, "double": 8, "bigint": 8, "string": 16}[out.df.schema[c].dataType.simpleString()] for c in out.columns)
        rows.append((operator, n, d_out, pad, *costs.plan_counts(out.trace.steps), width * d_out))
    return spark.createDataFrame(rows, "operator string, d_in long, d_out long, pad string, sorts int, compactions int, expansions int, tree_passes int, linear_passes int, bytes_out long")


# Sizes by plain SQL; what a plan does is fixed by the method, and read from the trace of the run on the other side.
add(
    "measure_runs",
    """WITH c AS (SELECT (SELECT count(*) FROM supplier) AS s, (SELECT count(*) FROM customer) AS u, (SELECT count(*) FROM supplier JOIN customer ON s_nationkey = c_nationkey) AS j, (SELECT count(*) FROM events) AS e,
(SELECT count(*) FROM events WHERE value > 300) AS h, (SELECT count(*) FROM lineitem) AS l, (SELECT count(*) FROM orders) AS o, (SELECT count(DISTINCT l_suppkey) FROM lineitem) AS g),
t(operator, d_in, d_out, pad, sorts, compactions, expansions, tree_passes, linear_passes, width) AS (
SELECT 'join_many', s + u, j, 'exact', 2, 2, 2, 6, 0, 20 FROM c UNION ALL SELECT 'join_many_pow2', s + u, CAST(pow(2, ceil(log2(j))) AS BIGINT), 'pow2', 2, 2, 2, 6, 0, 20 FROM c
UNION ALL SELECT 'sx_join', s + u, j, 'exact', 5, 0, 2, 2, 4, 20 FROM c UNION ALL SELECT 'join_fk', l + o, l, 'exact', 1, 1, 0, 1, 0, 24 FROM c UNION ALL SELECT 'ss_fk_join', l + o, l, 'exact', 2, 0, 0, 0, 1, 24 FROM c
UNION ALL SELECT 'filter', e, h, 'exact', 0, 1, 0, 0, 0, 32 FROM c UNION ALL SELECT 'filter_keep_size', e, e, 'none', 0, 0, 0, 0, 0, 32 FROM c UNION ALL SELECT 'ss_filter', e, h, 'exact', 1, 0, 0, 0, 0, 32 FROM c
UNION ALL SELECT 'group', l, g, 'exact', 1, 1, 0, 1, 0, 16 FROM c UNION ALL SELECT 'group_keep_size', l, l, 'none', 1, 0, 0, 1, 0, 16 FROM c UNION ALL SELECT 'group_presorted', l, l, 'none', 0, 0, 0, 1, 0, 16 FROM c
UNION ALL SELECT 'ss_group', l, g, 'exact', 2, 0, 0, 0, 1, 16 FROM c)
SELECT operator, d_in, d_out, pad, sorts, compactions, expansions, tree_passes, linear_passes, CAST(width * d_out AS BIGINT) AS bytes_out FROM t""",
    _measured,
)
_L = "CAST(log2(n) AS BIGINT)"
add(
    "measure_cost_model",
    f"""WITH g AS (SELECT n, CAST(32 AS BIGINT) AS p FROM ({_LENGTHS})), o AS (SELECT unnest({costs.COST_ROWS!r}) AS operator)
SELECT operator, n, p, round(CASE WHEN operator LIKE 'oi_%' THEN n * 4 * {_L} * {_L} * log2(log2(n)) WHEN operator IN ('all_pairs', 'hybrid_join') THEN CAST(n AS DOUBLE) * n WHEN operator = 'hybrid_group' THEN n * {_L} * {_L}
WHEN operator = 'broker_join' THEN CAST(n AS DOUBLE) * n * pow({_L}, 3) WHEN operator = 'filter' THEN n * {_L} / p ELSE n * {_L} * {_L} / p END + CASE WHEN operator = 'sx_join' THEN n * {_L} WHEN operator IN ('ss_fk_join', 'ss_group') THEN n ELSE 0 END, 3) AS cost FROM g, o""",
    lambda s, d: costs.cost_frame(_lengths(s, d)),
)


def _ratios(spark: SparkSession, d: str) -> DataFrame:
    s, c = table(spark, d, "supplier", F.col("s_nationkey").alias("k")), table(spark, d, "customer", F.col("c_nationkey").alias("k"))
    sizes = {"wl_sq1": s.join(c, "k").count(), "wl_sq2": s.join(s.select("k"), "k").count(), "wl_sq3": c.groupBy("k").count().agg(F.sum(F.col("count") * F.col("count"))).first()[0]}
    rows = [(w, x, v, published_size(v, ("pow", x)), round(pad_ratio(v, published_size(v, ("pow", x))), 6)) for w, v in sizes.items() for x in (2, 3, 10)]
    return spark.createDataFrame(rows, "workload string, x long, d long, published long, ratio double")


add(
    "measure_pad_ratio",
    """WITH t AS (SELECT 'wl_sq1' AS workload, (SELECT count(*) FROM supplier JOIN customer ON s_nationkey = c_nationkey) AS d UNION ALL SELECT 'wl_sq2', (SELECT count(*) FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey)
UNION ALL SELECT 'wl_sq3', (SELECT count(*) FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey)), p AS (SELECT x, k, CAST(round(pow(x, k)) AS BIGINT) AS size FROM (SELECT unnest([2, 3, 10]) AS x), (SELECT unnest(range(0, 40)) AS k) WHERE pow(x, k) < 1e15)
SELECT workload, CAST(x AS BIGINT) AS x, d, min(size) AS published, round(min(size) / d, 6) AS ratio FROM t JOIN p ON size >= d GROUP BY workload, x, d""",
    _ratios,
)


def _games(operators: tuple[str, ...]):
    def run(spark: SparkSession, d: str) -> DataFrame:
        a = table(spark, d, "supplier", F.col("s_nationkey").cast("long").alias("k"), F.col("s_suppkey").alias("v0"))
        b = table(spark, d, "customer", F.col("c_nationkey").cast("long").alias("k"), F.col("c_custkey").alias("v1"))
        one = b.select("k", (F.col("v1") % 3 - 1).alias("v"))
        multi = b.select("k", (F.col("v1") % 3).alias("v"))
        fk = (a.groupBy("k").agg(F.min("v0").alias("v0")), b)
        rows = []
        for op in operators:
            tables = (a, b) if op == "join_many" else fk if op == "join_fk" else (multi,) if op == "spread" else (one,)
            real, ideal = simulate.game(spark, op, 2, *tables)
            rows.append((op, real == ideal))
        return spark.createDataFrame(rows, "operator string, same boolean")

    return run


for _group, _names in {"scan": ("segscan", "spread", "compact"), "sort": ("sort", "shuffle"), "join": ("join_many", "join_fk"), "filter": ("filter", "filter_shuffle", "filter_keep_size", "group", "group_keep_size")}.items():
    add(f"sim_{_group}", f"SELECT unnest({list(_names)!r}) AS operator, TRUE AS same", _games(_names))


# Worked examples.
def _fig2(spark: SparkSession, d: str) -> DataFrame:
    t = load(table(spark, d, "events", F.col("event_id").alias("pos"), cents("value").alias("d"), F.expr("event_id div 7").alias("g")), ["pos"])
    t = segscan_many(tag_runs(t, ["g"], "b"), [Scan("prefix", "d"), Scan("suffix", "d", "suffix"), Scan("total", "d", "full")], "b")
    return duplicate(t, {"dup": "d"}, "b").rows().select("pos", "d", "prefix", "suffix", "total", "dup")


add(
    "fig2_scan",
    """SELECT pos, d, CAST(coalesce(sum(d) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS prefix, CAST(coalesce(sum(d) OVER (w ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) AS BIGINT) AS suffix,
CAST(sum(d) OVER (PARTITION BY pos // 7) AS BIGINT) AS total, first_value(d) OVER w AS dup FROM (SELECT event_id AS pos, CAST(round(value * 100) AS BIGINT) AS d FROM events) WINDOW w AS (PARTITION BY pos // 7 ORDER BY pos)""",
    _fig2,
)


def _fig6(spark: SparkSession, d: str) -> DataFrame:
    out = spread(load(table(spark, d, "events", F.col("event_id").alias("item"), (1 + F.col("event_id") % 3).cast("long").alias("m")), ["item"]), "m")
    return out.df.where(F.col(POS) < out.n).select(F.col(POS).alias("slot"), "item")


add(
    "fig6_spread",
    "SELECT CAST(s + i AS BIGINT) AS slot, CASE WHEN i = 0 THEN item END AS item FROM (SELECT item, s, unnest(range(m)) AS i FROM (SELECT event_id AS item, 1 + event_id % 3 AS m, sum(1 + event_id % 3) OVER (ORDER BY event_id) - (1 + event_id % 3) AS s FROM events))",
    _fig6,
)


def _fig7(spark: SparkSession, d: str) -> DataFrame:
    left = load(table(spark, d, "events", F.expr("event_id div 4").alias("k"), F.col("event_id").alias("l")))
    right = load(table(spark, d, "events", F.expr("event_id div 3").alias("k"), F.col("event_id").alias("r")))
    return join_many(left, right, "k").rows()


add("fig7_join", "SELECT k, l, r FROM (SELECT event_id // 4 AS k, event_id AS l FROM events) JOIN (SELECT event_id // 3 AS k, event_id AS r FROM events) USING (k)", _fig7)
