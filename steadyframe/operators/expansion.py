"""Spreading rows apart by given multiplicities, and filling the gaps."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.nets import schedule_hash, spread_levels, stride_route, stripe_level
from .compaction import compact, moved
from .layout import BLOCK_ROWS, POS, REAL, SteadyTable, blanked, exchange, keep, map_blocks, place, resize, rows_for, shape_for, through_stripes, to_blocks
from .segscan import LINEAR_ROWS, Scan, collect_nodes, duplicate, linear_scan, segscan_many


def spread_plan(t: SteadyTable, m: str, dest: str = "_dest", scan: str = "tree", level: str = "G1") -> tuple[SteadyTable, int]:
    """Adds the first slot of each row (exclusive prefix sum of m; dummies count nothing) and gives the total."""
    own = t.with_columns(_m=F.when(F.col(REAL), F.coalesce(F.col(m), F.lit(0))).otherwise(0).cast("long"))
    done = linear_scan(own, [Scan(dest, "_m")], None) if scan == "linear" else segscan_many(own, [Scan(dest, "_m")], None, level)
    last = collect_nodes(done, lambda x: (x.column(dest)[-1].as_py() or 0) + (x.column("_m")[-1].as_py() or 0), [dest, "_m"])
    return replace(done, df=done.df.drop("_m")), int(last[-1])


def spread(
    t: SteadyTable, m: str, d_out: int | None = None, method: str = "network", level: str = "G1", compacted: bool = False, planned: int | None = None,
) -> SteadyTable:
    """Row i goes to slot sum(m[:i]); other slots are dummies with null columns. Rows of multiplicity 0 vanish.

    ``d_out`` is the published length (default: the exact total). Methods: network (inverse compaction), stride
    (the sequential distribution of the earlier design, one task), strides (the same, beyond the rows of one task by blocks), native (chunked explode, G0). ``compacted``: rows to come lie in front;
    ``planned``: t has their first slots as ``_dest`` already, and this is the total.
    """
    if method == "native":
        return _native(t, m, d_out)
    if not compacted:
        t, _ = compact(t, F.col(m) > 0, method="sort" if method in ("stride", "strides") else "network", level=level)
        t = replace(t, df=t.df.withColumn(REAL, F.col(REAL) & F.coalesce(F.col(m) > 0, F.lit(False))))
    total = planned
    if total is None:
        t, total = spread_plan(t, m, scan="linear" if method in ("stride", "strides") else "tree", level=level)
    size = total if d_out is None else d_out
    if size < total:
        raise ValueError("the published length is less than the rows that come out")
    if method in ("stride", "strides"):
        rows = rows_for(max(size, t.size), t.blocks)
        if method == "strides" and t.blocks * rows > LINEAR_ROWS:
            blocks = max(t.blocks, shape_for(t.spark, size)[0])
            rows = rows_for(max(size, t.size), blocks)
            wide = replace(place(t.df, t.size, blocks, rows, t.trace, t.published), n=t.n)
            return replace(_stride_blocks(wide), n=size)
        out = _stride(resize(t, max(size, 0), rows))
        short = rows_for(size, t.blocks)
        return resize(out, size, short) if short < rows else replace(out, n=size)
    blocks = max(t.blocks, shape_for(t.spark, size)[0] if size > t.blocks * BLOCK_ROWS else 1)
    return replace(_network(t, size, blocks, rows_for(size, blocks), level), n=size)


def _network(t: SteadyTable, n: int, blocks: int, rows: int, level: str) -> SteadyTable:
    """The rows of t, together at the front in order of ``_dest``, to their slots in blocks of ``rows``.

    The table is cut or filled up to that length on the way to the first levels, not before.
    """
    same = (t.blocks, t.block_rows) == (blocks, rows)

    def targets(x: pa.Table) -> np.ndarray:
        real = x.column(REAL).to_numpy(zero_copy_only=False)
        dest = x.column("_dest").fill_null(0).to_numpy()[real]
        return np.bincount(dest // rows, minlength=blocks)

    counts = np.sum(collect_nodes(t, targets, [REAL, "_dest"]), axis=0)
    before = np.concatenate([[0], np.cumsum(counts)]).astype(np.int64)
    size = blocks * rows
    t.trace.note("expansion", schedule_hash("spread", size) if size <= 1 << 16 else size)
    # Real rows are at most as many as slots, and at the front: what is cut off is dummies.
    df = t.df.where(F.col(POS) < size) if size < t.size else t.df
    if size > t.size:
        fill = t.spark.range(t.size, size).select(F.col("id").alias(POS), F.lit(False).alias(REAL), *[F.lit(None).cast(t.df.schema[c].dataType).alias(c) for c in t.columns])
        df = df.select(POS, REAL, *t.columns).unionByName(fill)
    t = replace(t, df=df, n=n, blocks=blocks, block_rows=rows)

    def outer(x: pa.Table, first: int) -> pa.Table:
        def run(cols):
            step = blocks // 2
            while step >= 1:
                cols = stripe_level(cols, before, blocks, step, rows, first, 0)
                step //= 2
            return cols

        return moved(x, np.arange(x.num_rows), run, level)

    def inner(x: pa.Table) -> pa.Table:
        block = int(x.column(POS)[0].as_py()) // rows
        real = x.column(REAL).to_numpy(zero_copy_only=False)
        taken = np.zeros(rows, dtype=bool)
        taken[x.column("_dest").fill_null(0).to_numpy()[real] - block * rows] = True
        z0 = int(before[block] % rows)
        x = moved(x, np.arange(rows), lambda cols: spread_levels(cols, taken, z0), level)
        return x if level == "G2" else blanked(x, np.arange(rows), x.column(REAL).to_numpy(zero_copy_only=False).astype(bool))

    if blocks > 1:
        out = to_blocks(replace(t, df=through_stripes(t, outer, "to_stripes")), then=inner)
    elif same:
        out = replace(t, df=keep(map_blocks(t.df, inner, t.df.schema)))
    else:
        out = to_blocks(t, then=inner)
    return replace(out, df=_blank(out.df) if level == "G2" else out.df, sorted_by=())


def _blank(df):
    """Dummies carry no values."""
    return df.select(POS, REAL, *[F.when(F.col(REAL), F.col(c)).alias(c) for c in df.columns if c not in (POS, REAL)])


def _stride(t: SteadyTable) -> SteadyTable:
    def route(x: pa.Table) -> pa.Table:
        real = x.column(REAL).to_numpy(zero_copy_only=False)
        dest = x.column("_dest").fill_null(0).to_numpy()
        (index,), landed = stride_route([np.arange(x.num_rows)], dest, real)
        out = x.take(pa.array(np.where(landed, index, 0)))
        out = out.set_column(out.schema.get_field_index(POS), x.schema.field(POS), x.column(POS))
        return out.set_column(out.schema.get_field_index(REAL), x.schema.field(REAL), pa.array(landed))

    if t.size > LINEAR_ROWS:
        raise ValueError("the sequential distribution takes one task and is refused for tables of this size")
    t.trace.note("linear", t.size)
    t.trace.note("expansion", t.size)
    one = map_blocks(t.df.repartitionById(1, F.lit(0)), route, t.df.schema)
    return to_blocks(replace(t, df=_blank(one), sorted_by=()))


def _stride_levels(x: pa.Table, strides: list[tuple[int, int]]) -> pa.Table:
    """A task's rows by strides (in slots, and in rows of the task), large to small: who has that far to go or farther goes. Places stay; what leaves the task is dropped."""
    place_of, n = x.column(POS).to_numpy(), x.num_rows
    real = x.column(REAL).to_numpy(zero_copy_only=False).copy()
    index, dest = np.arange(n), x.column("_dest").fill_null(0).to_numpy().copy()
    for step, rows in strides:
        at = np.flatnonzero(real & (dest - place_of >= step))
        real[at] = False
        at = at[at + rows < n]
        moved_index, moved_dest = index[at], dest[at]
        index[at + rows], dest[at + rows], real[at + rows] = moved_index, moved_dest, True
    return blanked(x, index, real)


def _stride_blocks(t: SteadyTable) -> SteadyTable:
    """The sequential distribution by blocks: strides of whole blocks in stripes; then each block with the one before it, from which shorter strides may enter."""
    blocks, rows = t.blocks, t.block_rows
    t.trace.note("linear", t.size)
    t.trace.note("expansion", t.size)
    width = rows // blocks
    far = [(s * rows, s * width) for s in (blocks >> k for k in range(1, blocks.bit_length()))]
    near = [(rows >> k, rows >> k) for k in range(1, rows.bit_length())]
    df = through_stripes(t, lambda x, _first: _stride_levels(x, far), "to_stripes") if blocks > 1 else t.df

    def twice(x: pa.Table) -> pa.Table:
        block = x.column(POS).to_numpy() // rows
        own = x.append_column("_block", pa.array(block, pa.int64()))
        behind = own.set_column(own.num_columns - 1, "_block", pa.array(block + 1, pa.int64()))
        return pa.concat_tables([own, behind.filter(pa.array(block + 1 < blocks))])

    def enter(x: pa.Table) -> pa.Table:
        x = _stride_levels(x, near)
        return x.slice(x.num_rows - rows)

    doubled = map_blocks(df, twice, T.StructType([*t.df.schema.fields, T.StructField("_block", T.LongType())]))
    dealt = exchange(doubled, blocks, lambda x: x.column("_block").to_numpy(), t.trace, "strides", drop=("_block",))
    return replace(t, df=keep(map_blocks(dealt, enter, t.df.schema)), sorted_by=())


def _native(t: SteadyTable, m: str, d_out: int | None, chunk: int = 65_536) -> SteadyTable:
    """Explode in chunks, so that a row of very many copies is shared by many tasks; then leave the first copy of each."""
    planned, total = spread_plan(t, m)
    size = total if d_out is None else d_out
    real = planned.df.where(F.col(REAL) & (F.col(m) > 0)).withColumn(POS, F.col("_dest"))
    rows = rows_for(size, t.blocks)
    gaps = real.select(POS, F.col(m).alias("_m")).select(POS, "_m", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("_m") - 1) / chunk))).alias("_c"))
    gaps = gaps.repartition(t.blocks).select(F.explode(F.sequence(F.col(POS) + F.col("_c") * chunk, F.col(POS) + F.least(F.col("_m"), (F.col("_c") + 1) * chunk) - 1)).alias("_slot"), F.col(POS).alias("_head"))
    empty = gaps.where("_slot <> _head").select(F.col("_slot").alias(POS), F.lit(False).alias(REAL))
    full = real.unionByName(empty, allowMissingColumns=True)
    if size > total:
        full = full.unionByName(t.spark.range(total, size).select(F.col("id").alias(POS), F.lit(False).alias(REAL)), allowMissingColumns=True)
    return place(full, size, t.blocks, rows, t.trace, t.published)


def fill_down(t: SteadyTable, columns: list[str] | None = None, until: int | None = None, level: str = "G1") -> SteadyTable:
    """Empty slots take the values of the real row before them; slots from ``until`` on stay dummies."""
    columns = columns or t.columns
    if level != "G2":
        return _filled_down(t, columns, t.n if until is None else until)
    tagged = t.with_columns(_tag=F.when(F.col(REAL), 0).otherwise(1))
    names = {f"_f{i}": c for i, c in enumerate(columns)}
    filled = duplicate(tagged, names, "_tag", level=level)
    live = F.col(POS) < (t.n if until is None else until)
    return replace(t, df=filled.df.select(POS, live.alias(REAL), *[F.when(live, F.col(f)).alias(c) for f, c in names.items()]))


def _filled_down(t: SteadyTable, columns: list[str], until: int) -> SteadyTable:
    """The copies of ``duplicate`` with real rows as heads, and dummies from ``until`` on, in one pass."""
    t.trace.note("scans", "tree", ("copy",))

    def last(x: pa.Table):
        at = np.flatnonzero(x.column(REAL).to_numpy(zero_copy_only=False))
        return [x.column(c)[int(at[-1])].as_py() for c in columns] if len(at) else None

    carry, now = [], None
    for row in collect_nodes(t, last, [REAL, *columns]):
        carry.append(now)
        now = row if row is not None else now
    rows = t.block_rows

    def finish(x: pa.Table) -> pa.Table:
        place_of = x.column(POS).to_numpy()
        real, live = x.column(REAL).to_numpy(zero_copy_only=False).astype(bool), place_of < until
        heads = carry[int(place_of[0]) // rows]
        at = np.maximum.accumulate(np.where(real, np.arange(x.num_rows) + 1, 0))
        index = pa.array(at, mask=~live)
        made = {POS: x.column(POS), REAL: pa.array(live)}
        for k, c in enumerate(columns):
            col = x.column(c)
            head = pa.array([heads[k] if heads else None], type=col.type)
            made[c] = pa.chunked_array([head, *col.chunks]).combine_chunks().take(index)
        return pa.table(made)

    schema = T.StructType([t.df.schema[c] for c in [POS, REAL, *columns]])
    return replace(t, df=keep(map_blocks(t.df, finish, schema)))


def expand_rows(t: SteadyTable, m: str, d_out: int | None = None, method: str = "network", level: str = "G1") -> SteadyTable:
    """Each row m times, side by side."""
    total_known = spread(t, m, d_out, method, level)
    last = collect_nodes(total_known, lambda x: _end(x, m), [REAL, m])
    return fill_down(total_known, until=max(last), level=level)


def _end(x: pa.Table, m: str) -> int:
    real = np.flatnonzero(x.column(REAL).to_numpy(zero_copy_only=False))
    return int(x.column(POS)[int(real[-1])].as_py() + x.column(m)[int(real[-1])].as_py()) if len(real) else 0


