"""Many-to-many and foreign-key joins of steady shape, and the match forms that follow from their counts."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.types import StructType

from ..functions.padding import published_size
from ..functions.tiles import FIELD, left_slots, right_slots
from ..functions.words import from_raw, pack_columns, unpack, width
from .compaction import compact
from .expansion import fill_down, spread, spread_plan
from .layout import BATCH_ROWS, BLOCK_ROWS, POS, REAL, SteadyTable, added, block_batches, by_block, chosen, chunks_for, from_tasks, in_order, keep, map_blocks, resize, rows_for, send_chunks, shape_for, stack, whole
from .segscan import Scan, _differs, collect_nodes, duplicate, segscan_many, tag_runs
from .sorting import fixed_sort


def aligned_slot(a: Column, b: Column, p: Column, g: Column) -> Column:
    """Slot of the p-th copy of right rows in a run of a left and b right rows that begins at slot g.

    Right row r = p div a has a copies, one for each left row c = p mod a; it belongs to slot g + c * b + r.
    """
    c, r = p % a, F.floor(p / a)
    return (g + c * b + r).cast("long")


def with_slot(t: SteadyTable, columns: list[str], copy: Callable[[pa.RecordBatch], tuple[np.ndarray, np.ndarray]]) -> SteadyTable:
    """Columns, and ``_slot`` as ``aligned_slot`` has it; dummies keep their places. ``copy``: each row's number among the copies of its run, and where the run begins."""

    def slot(x: pa.RecordBatch) -> pa.Array:
        real = x.column(REAL).to_numpy(zero_copy_only=False).astype(bool)
        a, b = (x.column(c).fill_null(0).to_numpy() for c in ("_m0", "_m1"))
        a, (p, g) = np.maximum(a, 1), copy(x)
        return pa.array(np.where(real, g + p % a * b + p // a, x.column(POS).to_numpy()), pa.int64())

    return replace(t, df=added(t.df, "_slot", T.LongType(), slot)).select(*columns, "_slot")


def counted(t0: SteadyTable, t1: SteadyTable, on: list[str], sort: str | None = None, level: str = "G1") -> SteadyTable:
    """Both tables stacked, in order of key and table, with how many rows of each table the row's key has (_m0, _m1).

    Null keys match nothing: their counts are those of their own table alone.
    """
    both = fixed_sort(stack(t0, t1), [*on, "_tid"], sort, level=level)
    tagged = tag_runs(both, on)
    null = F.lit(False)
    for c in on:
        null = null | F.col(c).isNull()
    own = tagged.with_columns(
        _is0=(F.col(REAL) & (F.col("_tid") == 0)).cast("long"), _is1=(F.col(REAL) & (F.col("_tid") == 1)).cast("long"), _null=null
    )
    done = segscan_many(own, [Scan("_m0", "_is0", "full"), Scan("_m1", "_is1", "full")], "_tag", level)
    keyless = F.col("_null")
    return done.with_columns(
        _m0=F.when(keyless, F.col("_is0")).otherwise(F.col("_m0")), _m1=F.when(keyless, F.col("_is1")).otherwise(F.col("_m1"))
    )


def _side(t: SteadyTable, tid: int, n: int, columns: list[str], level: str = "G1") -> SteadyTable:
    """The rows of one table that match, at the front, cut to that table's size; the rest are dummies."""
    other = "_m1" if tid == 0 else "_m0"
    hit = (F.col("_tid") == tid) & (F.col(other) > 0)
    front, _ = compact(t, hit, level=level)
    kept = replace(front, df=front.df.withColumn(REAL, F.col(REAL) & F.coalesce(hit, F.lit(False))))
    rows = rows_for(n, t.blocks)
    return resize(kept.select(*columns), n, rows)


def _total(t: SteadyTable, m: str) -> int:
    def fold(x):
        real = x.column(REAL).to_numpy(zero_copy_only=False)
        return int(x.column(m).fill_null(0).to_numpy()[real].sum())

    return sum(collect_nodes(t, fold, [REAL, m]))


def join_many(
    t0: SteadyTable, t1: SteadyTable, on: list[str] | str, pad: str | tuple[str, int] = "exact", d_out: int | None = None, sort: str | None = None,
    level: str = "G1", expand: str | None = None,
) -> SteadyTable:
    """All pairs of rows with equal keys, as many slots as published. Columns of the two tables must differ but for the keys.

    Two sorts, two compactions, two spreads, and scans; where a row's run begins among the slots is scanned before rows are multiplied. At G2 all
    columns are of fixed width and go through the networks. ``d_out`` fixes the published size from outside (for simulators, and where the caller
    knows it); it must be no less than the true one. Published: the input sizes and the output size under ``pad``.

    ``expand``: 'network' is that; 'blocks' brings both tables whole to the driver, which plans, and makes each block of slots from the planned sides, of which every task gets the whole (at G2 by shifts and masks, of columns of fixed width). By default
    blocks where both tables fit a task and the output is many times as large (``by_blocks``, from public sizes), else the network.
    """
    blind = level == "G2" and fixed(t0) and fixed(t1)
    if expand not in (None, "network", "blocks") or (expand == "blocks" and level == "G2" and not blind):
        raise ValueError(f"no such expansion at {level}: {expand}")
    on = [on] if isinstance(on, str) else list(on)
    left, right = [c for c in t0.columns if c not in on], [c for c in t1.columns if c not in on]
    if set(left) & set(right):
        raise ValueError(f"columns of both tables: {sorted(set(left) & set(right))}")
    fits = expand is None and (level == "G1" or blind and t0.n * t1.n <= BLIND_SLOTS) and (t0.n + t1.n <= SIDE_ROWS or narrow(t0) and narrow(t1)) and by_blocks(t0.n, t1.n, t0.n * t1.n)
    if expand == "blocks" or fits:
        sides = _planned_sides(t0, t1, on, left, right)
        size = published_size(sides.total, pad, t0.n * t1.n) if d_out is None else d_out
        if size < sides.total:
            raise ValueError("the published size is less than the output")
        if expand == "blocks" or by_blocks(t0.n, t1.n, size):
            return _made_blocks(t0, t1, sides, size, level)
    both = counted(t0, t1, on, sort, level)
    l_side, total = spread_plan(_side(both, 0, t0.n, [*on, *left, "_m0", "_m1"], level), "_m1", level=level)
    r_side, _ = spread_plan(_side(both, 1, t1.n, [*on, *right, "_m0", "_m1"], level), "_m0", level=level)
    size = published_size(total, pad, t0.n * t1.n) if d_out is None else d_out
    if size < total:
        raise ValueError("the published size is less than the output")
    # The slot where a run begins is that of its first right row.
    begun = duplicate(tag_runs(r_side, on), {"_g": "_dest"}, "_tag", level=level)
    begun = begun.select(*right, "_m0", "_m1", "_g", "_dest")
    l_rows = fill_down(spread(l_side.select(*on, *left, "_dest"), "_m1", size, level=level, compacted=True, planned=total), [*on, *left], total, level)
    r_rows = fill_down(spread(begun, "_m0", size, level=level, compacted=True, planned=total), [*right, "_m0", "_m1", "_g"], total, level)
    begun_at = lambda x: x.column("_g").fill_null(0).to_numpy()
    placed = with_slot(r_rows, right, lambda x: (x.column(POS).to_numpy() - begun_at(x), begun_at(x)))
    aligned = fixed_sort(placed, ["_slot"], sort, level=level)
    out = zip_blocks(l_rows.select(*on, *left), aligned.select(*right))
    return replace(out, n=size).publish("join_many", size)


#: Rows of a table, or of both, that every task may hold: of any columns, and of few columns of fixed width.
SIDE_ROWS, NARROW_ROWS, NARROW_BYTES = 1 << 21, 1 << 24, 24
#: How many times as large as its tables an output must be before blocks are made from whole sides.
SIDE_RATIO = 8
#: Slots that a task makes at a time; at G2 those of a block, and of all blocks at most.
MADE_ROWS, BLIND_ROWS, BLIND_SLOTS = 1 << 16, 1 << FIELD - 1, 1 << 2 * (FIELD - 1)


def by_blocks(n0: int, n1: int, size: int) -> bool:
    return size > BLOCK_ROWS and n0 + n1 <= NARROW_ROWS and size >= SIDE_RATIO * (n0 + n1)


def narrow(t: SteadyTable) -> bool:
    """Whether rows are of fixed width and short: what the schema says, not the data."""
    kinds = [t.df.schema[c].dataType for c in t.columns]
    return all(isinstance(k, T.NumericType | T.BooleanType | T.DateType | T.TimestampType | T.TimestampNTZType) for k in kinds) and sum(_width(k) for k in kinds) <= NARROW_BYTES


def fixed(t: SteadyTable) -> bool:
    """Whether all columns can go through networks."""
    return all(isinstance(t.df.schema[c].dataType, T.IntegralType | T.FloatType | T.DoubleType | T.BooleanType) for c in t.columns)


def _width(kind: T.DataType) -> int:
    return 16 if isinstance(kind, T.DecimalType) else 8


@dataclass
class Sides:
    """Both tables of a join whole, rows that match in front, in order of key and place. Left row i begins at slot ``begins[i]``; slot s of it takes right row s + ``shift[i]``."""

    lefts: pa.Table
    rights: pa.Table
    begins: np.ndarray
    shift: np.ndarray
    total: int
    fields: list[T.StructField]
    #: Of each right row: where its key's slots begin, right rows and slots of the key, and its number among the key's rows; no slots if it has no partner.
    runs: np.ndarray


def _planned_sides(t0: SteadyTable, t1: SteadyTable, on: list[str], left: list[str], right: list[str]) -> Sides:
    """The plan of a join made on the driver, which gets all rows of both tables, dummies too: what moves follows from the input sizes."""
    t0.trace.note("to driver", t0.n, t1.n)
    kinds = t0.df.select(*on).unionByName(t1.df.select(*on)).schema

    def whole(t: SteadyTable, cols: list[str]) -> pa.Table:
        found = t.df.where(F.col(POS) < t.n).select(POS, REAL, *[F.col(c).cast(kinds[c].dataType).alias(c) for c in on], *cols).toArrow()
        return found if (np.diff(found.column(POS).to_numpy()) > 0).all() else found.sort_by(POS)

    a, b = whole(t0, left), whole(t1, right)
    real = np.concatenate([x.column(REAL).to_numpy(zero_copy_only=False).astype(bool) for x in (a, b)])
    at = np.flatnonzero(real)
    keys = pa.concat_tables([a.select(on), b.select(on)]).take(pa.array(at))
    # A stable sort: rows of a key are in order of table and place.
    order = pc.sort_indices(keys, sort_keys=[(c, "ascending") for c in on], null_placement="at_start")
    keys, at = keys.take(order), at[order.to_numpy()]
    fresh, null = np.ones(len(at), dtype=bool), np.zeros(len(at), dtype=bool)
    for c in on if len(at) else []:
        col = keys.column(c).combine_chunks()
        null |= col.is_null().to_numpy(zero_copy_only=False)
        if c == on[0]:
            fresh[1:] = False
        fresh[1:] |= _differs(pa.chunked_array([col]), True)
    heads = np.flatnonzero(fresh)
    lengths = np.diff(np.append(heads, len(at)))
    of_right = at >= a.num_rows
    m1 = np.add.reduceat(of_right.astype(np.int64), heads) if len(heads) else np.zeros(0, dtype=np.int64)
    m0 = lengths - m1
    met = (m0 > 0) & (m1 > 0) & ~null[heads]
    hit = np.repeat(met, lengths)
    m0, m1 = m0[met], m1[met]

    def front(x: pa.Table, rows: np.ndarray, cols: list[str]) -> pa.Table:
        rest = np.ones(x.num_rows, dtype=bool)
        rest[rows] = False
        return x.select(cols).take(pa.array(np.concatenate([rows, np.flatnonzero(rest)]))).combine_chunks()

    copies = np.repeat(m1, m0)
    begins = np.cumsum(copies) - copies
    shift = np.repeat(np.cumsum(m1) - m1, m0) - begins
    total = int(copies.sum())
    runs = np.zeros((4, b.num_rows), dtype=np.int64)
    matched = int(m1.sum())
    runs[:, :matched] = [np.repeat(np.cumsum(m0 * m1) - m0 * m1, m1), np.repeat(m1, m1), np.repeat(m0 * m1, m1), np.arange(matched) - np.repeat(np.cumsum(m1) - m1, m1)]
    # As many numbers as rows: how many rows match does not show in what is sent.
    begins, shift = (np.concatenate([x, np.full(a.num_rows - len(x), np.iinfo(np.int64).max)]) for x in (begins, shift))
    fields = [*kinds.fields, *[t0.df.schema[c] for c in left], *[t1.df.schema[c] for c in right]]
    return Sides(front(a, at[hit & ~of_right], [*on, *left]), front(b, at[hit & of_right] - a.num_rows, right), begins, shift, total, fields, runs)


def _made_blocks(t0: SteadyTable, t1: SteadyTable, sides: Sides, size: int, level: str = "G1") -> SteadyTable:
    """The slots of a join from its planned sides: no slot is exchanged or kept, a task makes its own from the two sides.

    Every task gets both sides whole, so what goes where follows from the input sizes; how many slots a task makes follows from the
    published size. Slot s belongs to the last left row that begins at or before it, and to the right row that lies s less that beginning behind its key's first.
    At G2 a block is made whole, by passes over both sides and all its slots that follow from their numbers (``functions/tiles``).
    """
    spark, trace, total, fields = t0.spark, t0.trace, sides.total, sides.fields
    blind = level == "G2"
    blocks, rows = shape_for(spark, size, BLIND_ROWS) if blind else shape_for(spark, size)
    if blind and rows > BLIND_ROWS:
        raise ValueError("at G2 no blocks are made for so many slots")
    trace.note("to all", t0.n, t1.n, blocks, rows)
    right = sides.rights.column_names
    if blind:
        packed = [pack_columns(x, x.column_names) for x in (sides.lefts, sides.rights)]
        schemas = [x.schema for x in (sides.lefts, sides.rights)]
        sent = spark.sparkContext.broadcast((*packed, sides.begins, sides.runs, *schemas))
    else:
        sent = spark.sparkContext.broadcast((sides.lefts, sides.rights, sides.begins, sides.shift))
    slots_schema = T.StructType([T.StructField(POS, T.LongType()), T.StructField(REAL, T.BooleanType()), *fields])

    def made(lo: int, hi: int) -> pa.Table:
        """Columns of the real slots from lo to hi."""
        lefts, rights, begins, shift = sent.value
        first, last = np.searchsorted(begins, [lo, hi - 1], "right") - 1 if hi > lo else (0, -1)
        bounds = np.append(begins[first : last + 1], hi)
        bounds[0] = lo
        copies = np.diff(bounds)
        out = lefts.take(pa.array(np.repeat(np.arange(first, last + 1), copies)))
        found = rights.take(pa.array(np.repeat(shift[first : last + 1], copies) + np.arange(lo, max(lo, hi))))
        for c in right:
            out = out.append_column(c, found.column(c))
        return out

    def made_blind(lo: int, real: int) -> pa.Table:
        """Columns of the slots of the block at lo, of which the first ``real`` are handed on."""
        lefts, rights, begins, runs, *schemas = sent.value
        columns = {}
        for schema, words in zip(schemas, (left_slots(lefts, begins, lo, rows), right_slots(rights, runs, lo, rows, len(begins))), strict=True):
            found = unpack(words, [w for f in schema for w in (1, width(f.type))])
            columns |= {f.name: from_raw(found[2 * i + 1], found[2 * i], f.type) for i, f in enumerate(schema)}
        return pa.table(columns).slice(0, real)

    step = rows if blind else MADE_ROWS

    def run(upto: int, what: str):
        def task(batches):
            done = 0
            for block in (x for b in batches for x in b.column(0).to_pylist()):
                # Where only real rows are handed on, slots without one are not made.
                end = min((block + 1) * rows, min(upto, total) if what == "real" else upto)
                for lo in range(block * rows, end, step):
                    hi = min(lo + step, end)
                    real = max(min(hi, total) - lo, 0)
                    got = made_blind(lo, real) if blind else made(lo, lo + real)
                    if what == "real":
                        yield from got.combine_chunks().to_batches(BATCH_ROWS if blind else None)
                        continue
                    got = pa.table([c.combine_chunks() if not (short := hi - lo - real) else pa.concat_arrays([*c.chunks, pa.nulls(short, c.type)]) for c in got.columns], names=got.column_names)
                    got = got.add_column(0, REAL, pa.array(np.arange(lo, hi) < total)).add_column(0, POS, pa.array(np.arange(lo, hi)))
                    done += got.num_rows
                    if what == "slots":
                        yield from got.combine_chunks().to_batches(BATCH_ROWS if blind else None)
                if what == "count":
                    yield pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([done], pa.int64())], names=["t", "n"])

        return task

    def numbers(upto: int) -> DataFrame:
        tasks = max(1, -(-upto // rows))
        return spark.range(0, tasks, 1, tasks)

    if trace.measure:
        seen = numbers(blocks * rows).mapInArrow(run(blocks * rows, "count"), "t long, n long").collect()
        trace.note("made", tuple(sorted((r["t"], r["n"]) for r in seen)))
    df = numbers(blocks * rows).mapInArrow(run(blocks * rows, "slots"), slots_schema)
    out = SteadyTable(df, size, blocks, rows, trace, (), (*t0.published, *t1.published), (df, lambda n: numbers(n).mapInArrow(run(n, "real"), T.StructType(fields))))
    return out.publish("join_many", size)


def zip_blocks(a: SteadyTable, b: SteadyTable) -> SteadyTable:
    """Rows of equal place side by side: both sides go to the same block numbers, so nothing depends on values."""
    if (a.blocks, a.block_rows) != (b.blocks, b.block_rows):
        raise ValueError("layouts differ")
    names = b.columns
    sides = [chunks_for(a.df, by_block(a.block_rows)), chunks_for(chosen(b.df, [POS, *names]), by_block(a.block_rows))]
    both = sides[0].withColumn("_side", F.lit(0)).unionByName(sides[1].withColumn("_side", F.lit(1)))
    dealt = send_chunks(both, a.blocks, a.trace, "zip")
    schema = StructType([*a.df.schema.fields, *[b.df.schema[c] for c in names]])

    def pair(batches):
        found: tuple[list, list] = ([], [])
        for batch in batches:
            for side, data in zip(batch.column("_side").to_pylist(), batch.column("data"), strict=True):
                found[side].extend(pa.ipc.open_stream(data.as_buffer()).read_all().to_batches())
        if found[0]:
            l_part, r_part = (in_order(whole(x)) for x in found)
            assert np.array_equal(l_part.column(POS).to_numpy(), r_part.column(POS).to_numpy())
            for c in names:
                l_part = l_part.append_column(c, r_part.column(c))
            yield from block_batches(l_part)

    return replace(a, df=keep(from_tasks(dealt, pair, schema)), sorted_by=())


def join_fk(
    primary: SteadyTable, foreign: SteadyTable, on: list[str] | str, validate: str = "off", sort: str | None = None, level: str = "G1", method: str | None = None,
) -> SteadyTable:
    """One row per foreign row: its columns and those of the primary row with its key. Publishes no more than the input sizes.

    One sort, one scan, one compaction. A foreign row without a primary, or with a dummy one, becomes a dummy; its slot stays.
    ``validate='check'`` first tests the declared contract in a plain pass and raises, which publishes yes or no.

    ``method``: 'network' is that, its rows lie in front; 'whole' gives every task the whole primary table, in which it looks its block's keys up where they
    lie (no G2 form). By default whole where the primary table fits a task and the foreign one is more than a block (from sizes and schema), else the network.
    """
    if method not in (None, "network", "whole") or (method == "whole" and level == "G2"):
        raise ValueError(f"no such join at {level}: {method}")
    on = [on] if isinstance(on, str) else list(on)
    if validate == "check":
        check_foreign_key(primary.rows(), foreign.rows(), on)
    extra = [c for c in primary.columns if c not in on]
    own = [c for c in foreign.columns if c not in on]
    if set(extra) & set(own):
        raise ValueError(f"columns of both tables: {sorted(set(extra) & set(own))}")
    if method == "whole" or (method is None and level == "G1" and sort is None and by_lookup(primary, foreign, on)):
        return _looked_up(primary, foreign, on, extra)
    both = fixed_sort(stack(primary, foreign), [*on, "_tid"], sort, level=level)
    # A run begins at each change of key as well, so a row never takes the payload of another key.
    tagged = tag_runs(both, on)
    heads = tagged.with_columns(_tag=F.when((F.col("_tid") == 0) & F.col(REAL), 0).otherwise(F.col("_tag")), _primary=(F.col("_tid") == 0) & F.col(REAL))
    copied = duplicate(heads, {**{f"_d{i}": c for i, c in enumerate(extra)}, "_has": "_primary"}, "_tag", level=level)
    null = F.lit(False)
    for c in on:
        null = null | F.col(c).isNull()
    # Dummies of the foreign table must stay among its rows: they count as marked by table, not by being real.
    hit = F.col(REAL) & (F.col("_tid") == 1) & F.coalesce(F.col("_has"), F.lit(False)) & ~null
    cols = [F.when(hit, F.col(f"_d{i}")).alias(c) for i, c in enumerate(extra)]
    ready = replace(copied, df=copied.df.select(POS, REAL, *on, *own, *cols, hit.alias("_hit")))
    front, _ = compact(ready, F.col("_hit"), level=level)
    out = replace(front, df=front.df.withColumn(REAL, F.col(REAL) & F.coalesce(F.col("_hit"), F.lit(False))).drop("_hit"))
    rows = rows_for(foreign.n, out.blocks)
    return resize(out, foreign.n, rows).publish("join_fk", foreign.n)


def by_lookup(primary: SteadyTable, foreign: SteadyTable, on: list[str]) -> bool:
    kinds = [(primary.df.schema[c].dataType, foreign.df.schema[c].dataType) for c in on]
    return foreign.n > BLOCK_ROWS and primary.n <= SIDE_ROWS and all(a == b and isinstance(a, T.IntegralType | T.StringType) for a, b in kinds)


def _codes(table: pa.Table, on: list[str], values: list[pa.Array]) -> pa.Array:
    """One number for each row's key, null where a part is null or none of the ``values`` of its column."""
    code = None
    for c, known in zip(on, values, strict=True):
        own = pc.index_in(table.column(c), value_set=known, skip_nulls=True).cast(pa.int64())
        code = own if code is None else pc.add(pc.multiply(code, pa.scalar(max(len(known), 1), pa.int64())), own)
    return code.combine_chunks() if isinstance(code, pa.ChunkedArray) else code


def _looked_up(primary: SteadyTable, foreign: SteadyTable, on: list[str], extra: list[str]) -> SteadyTable:
    """The join by a look-up in the whole primary table, which every task gets, dummies too. No row of the foreign table moves."""
    primary.trace.note("to all", primary.n, foreign.blocks, foreign.block_rows)
    table = primary.df.where(F.col(POS) < primary.n).select(POS, REAL, *on, *extra).toArrow().sort_by(POS)
    table = table.filter(table.column(REAL)).drop_columns([POS, REAL]).combine_chunks()
    values = [pc.unique(table.column(c)).drop_null() for c in on]
    codes = _codes(table, on, values)
    # Of rows of equal key the last one, as the network has it; those with a null in the key match nothing.
    at = np.flatnonzero(codes.is_valid().to_numpy(zero_copy_only=False))[::-1]
    known, last = np.unique(codes.fill_null(-1).to_numpy()[at], return_index=True)
    sent = foreign.spark.sparkContext.broadcast((values, known, table.select(extra).take(pa.array(at[last])).combine_chunks()))
    fields = [*foreign.df.schema.fields, *[T.StructField(c, primary.df.schema[c].dataType) for c in extra]]

    def look(x: pa.Table) -> pa.Table:
        values, known, payload = sent.value
        code = _codes(x, on, values).fill_null(-1).to_numpy()
        row = np.searchsorted(known, code)
        hit = np.append(known, -2)[row] == code
        real = x.column(REAL).to_numpy(zero_copy_only=False).astype(bool) & hit
        found = payload.take(pa.array(np.where(real, row, 0), mask=~real))
        x = x.set_column(x.schema.get_field_index(REAL), x.schema.field(REAL), pa.array(real))
        for c in extra:
            x = x.append_column(c, found.column(c))
        return x

    df = keep(map_blocks(foreign.df, look, T.StructType(fields)))
    out = replace(foreign, df=df, trace=primary.trace, published=(*primary.published, *foreign.published))
    return out.publish("join_fk", foreign.n)


def check_foreign_key(primary: DataFrame, foreign: DataFrame, on: list[str]) -> None:
    twice = primary.groupBy(*on).count().where("count > 1").limit(1).count()
    orphan = foreign.join(primary, on, "left_anti").limit(1).count()
    if twice or orphan:
        raise ValueError("the foreign key contract does not hold")


def semi_or_anti(t0: SteadyTable, t1: SteadyTable, on: list[str] | str, how: str = "semi") -> SteadyTable:
    """Rows of t0 with (semi) or without (anti) a partner, cut to nothing: t0.n slots, the others dummies."""
    on = [on] if isinstance(on, str) else list(on)
    both = counted(t0, t1.select(*on), on)
    null = F.lit(False)
    for c in on:
        null = null | F.col(c).isNull()
    has = (F.col("_m1") > 0) & ~null
    hit = (F.col("_tid") == 0) & F.col(REAL)
    front, _ = compact(both, hit)
    real = F.col(REAL) & (F.col("_tid") == 0) & (has if how == "semi" else ~has)
    kept = replace(front, df=front.df.withColumn(REAL, F.coalesce(real, F.lit(False)))).select(*t0.columns)
    rows = rows_for(t0.n, kept.blocks)
    return resize(kept, t0.n, rows)


def join_native(t0: DataFrame, t1: DataFrame, on: list[str] | str) -> DataFrame:
    """The plain join (G0)."""
    return t0.join(t1, on)


def join_explained(t0: DataFrame, t1: DataFrame, key: str, order0: str, order1: str) -> DataFrame:
    """The plain twin that shows each step: counts, copies, slots; (key, order0, order1, slot)."""
    w0, w1 = Window.partitionBy(key).orderBy(order0), Window.partitionBy(key).orderBy(order1)
    a = t0.select(key, order0).withColumn("_c", F.row_number().over(w0) - 1)
    b = t1.select(key, order1).withColumn("_r", F.row_number().over(w1) - 1).withColumn("_b", F.count("*").over(Window.partitionBy(key)))
    return a.join(b, key).select(key, order0, order1, (F.col("_c") * F.col("_b") + F.col("_r")).alias("slot"))
