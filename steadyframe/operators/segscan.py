"""Segmented scans in two levels: blocks in parallel, and a tree over one node per block.

A segment is a run of rows that begins with tag 0. Each block is folded to one node; the driver holds a tree of
as many leaves as there are blocks, runs it up and down, and gives each block what comes into it from the left
and from the right; blocks then finish on their own. No rows are exchanged.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.nets import copy_down
from .layout import POS, REAL, SteadyTable, chosen, in_order, keep, map_blocks, source_of, whole


@dataclass(frozen=True)
class Monoid:
    """An associative operation with its neutral element; ``vector`` works on arrays, None as neutral is a missing value."""

    zero: object
    combine: Callable
    name: str = "custom"


def _least(a, b):
    return np.minimum(a, b)


def _most(a, b):
    return np.maximum(a, b)


BIG = np.iinfo(np.int64).max
OPS = {
    "sum": Monoid(0, np.add, "sum"),
    "count": Monoid(0, np.add, "count"),
    "min": Monoid(BIG, _least, "min"),
    "max": Monoid(-BIG, _most, "max"),
}


@dataclass
class Node:
    """Fold of a range of rows: carry from its last open segment, from its first, whether a segment begins in it."""

    tail: object
    head: object
    starts: bool
    first_starts: bool


def node_up(a: Node, b: Node, op: Monoid) -> Node:
    """Fold of two neighbouring ranges. What a's last segment carries runs on unless one begins in b, and b's head runs back unless one begins at it."""
    tail = b.tail if b.starts else op.combine(a.tail, b.tail)
    head = a.head if a.starts or b.first_starts else op.combine(a.head, b.head)
    return Node(tail, head, a.starts or b.starts, a.first_starts)


def tree_carries(leaves: list[Node], op: Monoid) -> tuple[list, list]:
    """For each leaf: what comes in from the left, and what comes in from the right."""
    n = 1 << max(0, len(leaves) - 1).bit_length()
    fill = Node(op.zero, op.zero, False, False)
    level = [*leaves, *[fill] * (n - len(leaves))]
    layers = [level]
    while len(level) > 1:
        level = [node_up(level[i], level[i + 1], op) for i in range(0, len(level), 2)]
        layers.append(level)
    left, right, nexts = [op.zero], [op.zero], [True]
    for below in reversed(layers[:-1]):
        l2, r2, n2 = [], [], []
        for i in range(0, len(below), 2):
            a, b = below[i], below[i + 1]
            from_left, from_right, stop = left[i // 2], right[i // 2], nexts[i // 2]
            l2 += [from_left, a.tail if a.starts else op.combine(from_left, a.tail)]
            # What a gets from the right: b's head, and on through b if no segment begins in it.
            through = b.head if b.starts or stop else op.combine(b.head, from_right)
            r2 += [op.zero if b.first_starts else through, from_right]
            n2 += [b.first_starts, stop]
        left, right, nexts = l2, r2, n2
    return left[: len(leaves)], right[: len(leaves)]


def local_prefix(v: np.ndarray, tag: np.ndarray, op: Monoid, fixed: bool = False) -> np.ndarray:
    """With-self prefix within segments; the first segment is taken as open to the left. ``fixed``: by doubling, whose places follow from the length."""
    if op.name in ("sum", "count") and not fixed:
        run = np.cumsum(v)
        start = np.where(tag == 0, np.arange(len(v)), 0)
        start = np.maximum.accumulate(start)
        base = np.where(start > 0, run[start - 1], 0)
        return run - base
    if op.name in OPS:
        # Doubling: after step d each row holds the fold of the 2d rows before it in its segment.
        seg = np.cumsum(tag == 0)
        out, d = v.copy(), 1
        while d < len(v):
            same = seg[d:] == seg[:-d]
            out[d:] = np.where(same, op.combine(out[d:], out[:-d]), out[d:])
            d *= 2
        return out
    out, last = np.empty(len(v), dtype=object), None
    for i in range(len(v)):
        last = v[i] if i == 0 or tag[i] == 0 else op.combine(last, v[i])
        out[i] = last
    return out


def local_suffix(v: np.ndarray, tag: np.ndarray, op: Monoid, fixed: bool = False) -> np.ndarray:
    """With-self suffix within segments; the last segment is taken as open to the right."""
    ends = np.ones(len(v), dtype=np.int64)
    ends[:-1] = tag[1:] != 0
    ends[-1] = 1
    back = ends[::-1].copy()
    if op.name == "custom":
        out, last = np.empty(len(v), dtype=object), None
        for i in range(len(v) - 1, -1, -1):
            last = v[i] if i == len(v) - 1 or ends[i] == 0 else op.combine(v[i], last)
            out[i] = last
        return out
    return local_prefix(v[::-1], back, op, fixed)[::-1]


def _values(table: pa.Table, column: str | None, op: Monoid) -> np.ndarray:
    if op.name == "count" or column is None:
        return table.column(REAL).to_numpy(zero_copy_only=False).astype(np.int64)
    col = table.column(column)
    if op.name == "present":
        return col.is_valid().to_numpy().astype(np.int64)
    if op.name == "custom":
        return np.array([op.zero if x is None else x for x in col.to_pylist()], dtype=object)
    col = col.fill_null(op.zero) if col.null_count else col
    return col.to_numpy().astype(np.int64)


def _tags(table: pa.Table, tag: str | None) -> np.ndarray:
    if tag is None:
        return np.where(table.column(POS).to_numpy() == 0, 0, 1)
    return np.nan_to_num(table.column(tag).to_numpy(zero_copy_only=False), nan=1).astype(np.int64)


def _node(v: np.ndarray, tag: np.ndarray, op: Monoid, fixed: bool = False) -> Node:
    starts = np.flatnonzero(tag == 0)
    tail = local_prefix(v, tag, op, fixed)[-1]
    if not len(starts):
        return Node(tail, tail, False, False)
    first = int(starts[0])
    head = local_suffix(v[:first], tag[:first], op)[0] if first else op.zero
    return Node(tail, head, True, first == 0)


#: Not-null values, counted: tells a least or greatest value of nothing from one that equals the neutral element.
PRESENT = Monoid(0, np.add, "present")


def collect_nodes(t: SteadyTable, function: Callable[[pa.Table], object], columns: list[str] | None = None, in_turn: bool = False) -> list:
    """One small Python value per block, in order of blocks: a driver round trip of as many rows as blocks.

    Only places and the columns that the function reads (None: all) go to Python. ``in_turn``: a block is read when the one before is done.
    """

    df = t.df if columns is None else chosen(t.df, [POS, *dict.fromkeys(c for c in columns if c and c != POS)])
    base, rows_of = source_of(df)

    def run(batches):
        found = [b for b in rows_of(batches) if b.num_rows]
        if found:
            table = in_order(whole(found))
            at = int(table.column(POS)[0].as_py())
            yield pa.RecordBatch.from_arrays([pa.array([at], pa.int64()), pa.array([pickle.dumps(function(table))], pa.binary())], names=["at", "node"])

    t.trace.note("nodes", t.blocks, t.block_rows)
    nodes = base.mapInArrow(run, "at long, node binary")
    if in_turn and t.blocks > 1:
        rdd, context = nodes.rdd, t.spark.sparkContext
        found = [r for k in range(rdd.getNumPartitions()) for r in context.runJob(rdd, list, [k])]
    else:
        found = nodes.collect()
    return [pickle.loads(r["node"]) for r in sorted(found, key=lambda r: r["at"])]


@dataclass(frozen=True)
class Scan:
    """One scan of a pass: output column, value column, kind (prefix, suffix, full), operation, and whether rows count themselves."""

    out: str
    value: str | None
    kind: str = "prefix"
    op: str | Monoid = "sum"
    with_self: bool = False

    @property
    def monoid(self) -> Monoid:
        return self.op if isinstance(self.op, Monoid) else OPS[self.op]


def _finish(v: np.ndarray, tag: np.ndarray, s: Scan, left, right, fixed: bool = False) -> np.ndarray:
    op, n = s.monoid, len(v)
    seg = np.cumsum(tag == 0)
    first_open = seg == 0
    last_open = seg == seg[-1]
    custom = op.name == "custom"
    with_carry = (lambda c, x: np.array([op.combine(c, y) for y in x], dtype=object)) if custom else op.combine
    after_carry = (lambda x, c: np.array([op.combine(y, c) for y in x], dtype=object)) if custom else op.combine
    if s.kind != "suffix":
        pre = local_prefix(v, tag, op, fixed)
        pre = np.where(first_open, with_carry(left, pre), pre)
        bare_pre = np.empty(n, dtype=pre.dtype)
        bare_pre[0] = left if tag[0] != 0 else op.zero
        bare_pre[1:] = np.where(tag[1:] == 0, op.zero, pre[:-1])
    if s.kind != "prefix":
        suf = local_suffix(v, tag, op, fixed)
        suf = np.where(last_open, after_carry(suf, right), suf)
    if s.kind == "prefix":
        return pre if s.with_self else bare_pre
    if s.kind == "suffix":
        if s.with_self:
            return suf
        out = np.empty(n, dtype=suf.dtype)
        out[-1] = right
        out[:-1] = np.where(tag[1:] == 0, op.zero, suf[1:])
        return out
    if custom:
        return np.array([op.combine(a, b) for a, b in zip(bare_pre, suf, strict=True)], dtype=object)
    return op.combine(bare_pre, suf)


def segscan_many(t: SteadyTable, scans: list[Scan], tag: str | None, level: str = "G1", how: str = "tree") -> SteadyTable:
    """Several scans over the same segments in one pass; ``tag`` None is one segment. Sums are in 64 bits; nulls count as neutral.

    min and max of nothing are null. ``full`` takes in the row itself.
    """
    fixed = level == "G2"
    read = [REAL, tag, *(s.value for s in scans)]
    # Beside each min or max goes a count of what there is.
    there = {k: replace(s, op=PRESENT) for k, s in enumerate(scans) if s.monoid.name in ("min", "max")}
    every = [*scans, *there.values()]
    t.trace.note("scans", how, tuple(s.kind for s in scans))

    def fold(table: pa.Table) -> list[Node]:
        tags = _tags(table, tag)
        return [_node(_values(table, s.value, s.monoid), tags, s.monoid, fixed) for s in every]

    nodes = collect_nodes(t, fold, read, how == "linear")
    carries = [tree_carries([b[k] for b in nodes], s.monoid) for k, s in enumerate(every)]
    rows = t.block_rows

    def finish(table: pa.Table) -> pa.Table:
        tags, block = _tags(table, tag), int(table.column(POS)[0].as_py()) // rows
        found = [_finish(_values(table, s.value, s.monoid), tags, s, left[block], right[block], fixed) for s, (left, right) in zip(every, carries, strict=True)]
        some = dict(zip(there, found[len(scans) :], strict=True))
        for k, (s, got) in enumerate(zip(scans, found, strict=False)):
            if s.monoid.name == "custom":
                table = table.append_column(s.out, pa.array(got.tolist()))
            else:
                table = table.append_column(s.out, pa.array(got.astype(np.int64), pa.int64(), mask=some[k] == 0 if k in some else None))
        return table

    kinds = [T.StructField(s.out, T.StringType() if s.monoid.name == "custom" else T.LongType()) for s in scans]
    schema = T.StructType([*t.df.schema.fields, *kinds])
    return replace(t, df=keep(map_blocks(t.df, finish, schema)))


def segscan(t: SteadyTable, value: str | None, tag: str | None, kind: str = "prefix", op: str | Monoid = "sum", out: str = "scan", with_self: bool = False, method: str = "tree", level: str = "G1") -> SteadyTable:
    """Segmented scan. ``dup`` copies a segment's first value to all its rows; method 'native' is a window (G0), 'linear' one task."""
    if op == "dup":
        return duplicate(t, {out: value}, tag)
    if method == "native":
        return _native(t, value, tag, kind, op, out, with_self)
    if method == "linear":
        return linear_scan(t, [Scan(out, value, kind, op, with_self)], tag)
    return segscan_many(t, [Scan(out, value, kind, op, with_self)], tag, level)


#: The most rows that the sequential baseline takes in its one task.
LINEAR_ROWS = 1 << 24


def linear_scan(t: SteadyTable, scans: list[Scan], tag: str | None) -> SteadyTable:
    """The sequential form: all rows in one task; beyond a row limit block after block, each with what those before carry on."""
    if t.size > LINEAR_ROWS:
        t.trace.note("linear", t.size)
        return segscan_many(t, scans, tag, how="linear")
    one = replace(t, blocks=1, block_rows=t.size, df=keep(map_blocks(t.df.repartitionById(1, F.lit(0)), lambda x: x, t.df.schema)))
    t.trace.note("linear", t.size)
    done = segscan_many(one, scans, tag, how="linear")
    back = done.df.repartitionById(t.blocks, F.floor(F.col(POS) / t.block_rows).cast("int"))
    return replace(t, df=keep(map_blocks(back, lambda x: x, back.schema)))


def _native(t: SteadyTable, value: str | None, tag: str | None, kind: str, op: str, out: str, with_self: bool) -> SteadyTable:
    """As window functions in two levels: over the rows of a segment in a block, and over the blocks of a segment.

    So neither one segment of all rows nor the numbering of segments is a task of its own. Between blocks only as many rows
    are ordered as there are blocks, or blocks of a segment.
    """
    df = t.df.withColumn("_block", F.floor(F.col(POS) / t.block_rows))
    if tag:
        own = F.when(F.col(tag) == 0, F.col(POS))
        last = df.groupBy("_block").agg(F.max(own).alias("_last"))
        before = last.select("_block", F.max("_last").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)).alias("_open"))
        df = df.withColumn("_seg", F.max(own).over(Window.partitionBy("_block").orderBy(POS))).join(F.broadcast(before), "_block")
        df = df.withColumn("_seg", F.coalesce("_seg", "_open", F.lit(-1))).drop("_open")
    else:
        df = df.withColumn("_seg", F.lit(-1))
    agg = {"sum": F.sum, "count": F.sum, "min": F.min, "max": F.max}[op]
    v = F.col(REAL).cast("long") if op == "count" else F.col(value)
    lo, hi = Window.unboundedPreceding, Window.unboundedFollowing
    here, there = Window.partitionBy("_seg", "_block").orderBy(POS), Window.partitionBy("_seg").orderBy("_block")
    here = here.rowsBetween(lo, hi) if kind == "full" else here.rowsBetween(lo, 0 if with_self else -1) if kind == "prefix" else here.rowsBetween(0 if with_self else 1, hi)
    # What other blocks give: those before, those behind, or both.
    sides = {"prefix": [(lo, -1)], "suffix": [(1, hi)], "full": [(lo, -1), (1, hi)]}[kind]
    parts = df.groupBy("_seg", "_block").agg(agg(v).alias("_part"))
    parts = parts.select("_seg", "_block", *[agg("_part").over(there.rowsBetween(*x)).alias(f"_c{i}") for i, x in enumerate(sides)])
    df = df.withColumn("_own", agg(v).over(here)).join(parts, ["_seg", "_block"])
    found = [F.col("_own"), *[F.col(f"_c{i}") for i in range(len(sides))]]
    if op in ("sum", "count"):
        got = sum((F.coalesce(c, F.lit(0)) for c in found[1:]), F.coalesce(found[0], F.lit(0)))
    else:
        got = (F.least if op == "min" else F.greatest)(*found)
    df = df.withColumn(out, got.cast("long")).select(*t.df.columns, out).repartitionById(t.blocks, F.floor(F.col(POS) / t.block_rows).cast("int"))
    return replace(t, df=keep(map_blocks(df, lambda x: x, df.schema)))


def duplicate(t: SteadyTable, columns: dict[str, str], tag: str, real: bool = False, level: str = "G1", how: str = "tree") -> SteadyTable:
    """Copies values of each segment's first row down the segment: new column -> source column. Any type, at G2 of fixed width.

    Rows before the first start get nulls. With ``real`` the first row's _real goes along as ``_head_real``.
    """
    sources = [*columns.values(), *([REAL] if real else [])]
    names = [*columns, *(["_head_real"] if real else [])]
    t.trace.note("scans", how, ("copy",))

    def last(table: pa.Table):
        at = np.flatnonzero(_tags(table, tag) == 0)
        return None if not len(at) else [table.column(c)[int(at[-1])].as_py() for c in sources]

    carry, now = [], None
    for row in collect_nodes(t, last, [tag, *sources], how == "linear"):
        carry.append(now)
        now = row if row is not None else now
    rows = t.block_rows

    def finish(table: pa.Table) -> pa.Table:
        block = int(table.column(POS)[0].as_py()) // rows
        tags = _tags(table, tag)
        if level == "G2":
            return _copied(table, tags, names, sources, carry[block])
        at = np.maximum.accumulate(np.where(tags == 0, np.arange(len(tags)) + 1, 0))
        for k, (new, old) in enumerate(zip(names, sources, strict=True)):
            col = table.column(old)
            head = pa.array([carry[block][k] if carry[block] else None], type=col.type)
            table = table.append_column(new, pa.chunked_array([head, *col.chunks]).combine_chunks().take(pa.array(at)))
        return table

    fields = [T.StructField(n, t.df.schema[c].dataType) for n, c in zip(names, sources, strict=True)]
    return replace(t, df=keep(map_blocks(t.df, finish, T.StructType([*t.df.schema.fields, *fields]))))


def _copied(table: pa.Table, tags: np.ndarray, names: list[str], sources: list[str], carry: list | None) -> pa.Table:
    """The copies of ``duplicate`` by doubling; the carry stands in a slot before the first."""
    kinds = [table.schema.field(c).type for c in sources]
    parts: list[np.ndarray] = []
    for k, (c, kind) in enumerate(zip(sources, kinds, strict=True)):
        if not (pa.types.is_integer(kind) or pa.types.is_floating(kind) or pa.types.is_boolean(kind)):
            raise TypeError(f"at G2 all columns must be of fixed width; {c} is {kind}")
        col = pa.chunked_array([pa.array([carry[k] if carry else None], type=kind), *table.column(c).chunks])
        parts += [col.fill_null(False if pa.types.is_boolean(kind) else 0).to_numpy(), col.is_null().to_numpy()]
    parts, _ = copy_down(parts, np.concatenate([[True], tags == 0]))
    for k, (new, kind) in enumerate(zip(names, kinds, strict=True)):
        table = table.append_column(new, pa.array(parts[2 * k][1:], kind, mask=parts[2 * k + 1][1:].astype(bool)))
    return table


def tag_runs(t: SteadyTable, keys: list[str], out: str = "_tag", nulls_equal: bool = True) -> SteadyTable:
    """Tag 0 where a run of equal keys begins, else 1; dummies never share a run with real rows.

    With ``nulls_equal`` null keys form one run; without it each is a run of its own.
    """

    def ends(table: pa.Table):
        pick = lambda i: [table.column(c)[i].as_py() for c in [REAL, *keys]]
        return pick(0), pick(table.num_rows - 1)

    edges = collect_nodes(t, ends, [REAL, *keys])
    joined = [False, *[edges[k - 1][1] == edges[k][0] and (nulls_equal or None not in edges[k][0][1:]) for k in range(1, len(edges))]]
    rows = t.block_rows

    def tag(table: pa.Table) -> pa.Table:
        block = int(table.column(POS)[0].as_py()) // rows
        fresh = np.zeros(table.num_rows, dtype=bool)
        fresh[0] = not joined[block]
        for c in [REAL, *keys]:
            fresh[1:] |= _differs(table.column(c), nulls_equal)
        return table.append_column(out, pa.array(np.where(fresh, 0, 1), pa.int32()))

    schema = T.StructType([*t.df.schema.fields, T.StructField(out, T.IntegerType())])
    return replace(t, df=keep(map_blocks(t.df, tag, schema)))


def _differs(col: pa.ChunkedArray, nulls_equal: bool) -> np.ndarray:
    import pyarrow.compute as pc

    a, b = col.slice(0, len(col) - 1), col.slice(1)
    unlike = pc.fill_null(pc.not_equal(a, b), True)
    if nulls_equal:
        unlike = pc.and_(unlike, pc.invert(pc.and_(pc.is_null(a), pc.is_null(b))))
    return unlike.to_numpy(zero_copy_only=False) if not isinstance(unlike, pa.ChunkedArray) else unlike.combine_chunks().to_numpy(zero_copy_only=False)


def native_full(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Segment totals on every row, as a plain window."""
    return df.withColumn("total", F.sum(value).over(Window.partitionBy(*keys)))
