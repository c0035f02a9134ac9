"""Sorts whose exchanges follow from sizes alone."""

from __future__ import annotations

import secrets
from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.nets import bitonic_lanes, bitonic_stages, schedule_hash
from ..functions.words import check_fixed, flip_sign, from_raw, pack, raw_bits, sort_words, unpack, valid_bits, width
from .compaction import moved
from .layout import POS, REAL, SteadyTable, added, by_block, chosen, exchange, keep, map_blocks, number_rows, place, through_stripes, to_blocks


def _order(table: pa.Table, keys: list[str]) -> np.ndarray:
    """Local order: real rows first, keys ascending with nulls first, then place."""
    if (packed := _one_number(table, keys)) is not None:
        return np.argsort(packed, kind="quicksort" if "_tie" in keys else "stable")
    found = pc.sort_indices(table, sort_keys=[(REAL, "descending"), *[(k, "ascending") for k in keys], (POS, "ascending")], null_placement="at_start")
    return found.to_numpy()


def _one_number(table: pa.Table, keys: list[str]) -> np.ndarray | None:
    """A row's keys in one number of 63 bits that compares as they do, where whole numbers are that small: a sort of one column takes a fraction of the time."""
    packed, used = (~table.column(REAL).to_numpy(zero_copy_only=False).astype(bool)).astype(np.int64), 1
    for k in keys:
        col = table.column(k)
        if not (pa.types.is_integer(col.type) or pa.types.is_boolean(col.type)) or pa.types.is_uint64(col.type):
            return None
        span = pc.min_max(col)
        low, high = span["min"].as_py(), span["max"].as_py()
        if low is None:
            continue
        low, high = int(low), int(high)
        bits = (high - low + 1).bit_length()
        used += bits
        if used > 63:
            return None
        # Null is 0 and the least value 1.
        value = col.cast(pa.int64()).fill_null(low).to_numpy() - low + 1
        packed = packed << bits | (value if not col.null_count else np.where(col.is_valid().to_numpy(), value, 0))
    return packed


def key_lanes(table: pa.Table, keys: list[str], level: str = "G1") -> list[np.ndarray]:
    """Integers that compare, lane by lane, as the rows do: real first, then for each key null before not null, and its value.

    Values of fixed width are mapped without a look at other rows. Others get their rank among the task's values, which G2 does not allow.
    """
    lanes = [(~table.column(REAL).to_numpy(zero_copy_only=False).astype(bool)).astype(np.int8)]
    for k in keys:
        col = table.column(k).combine_chunks()
        kind = col.type
        lanes.append(col.is_valid().to_numpy(zero_copy_only=False).astype(np.int8))
        if pa.types.is_floating(kind):
            v = col.fill_null(0).to_numpy(zero_copy_only=False).astype(np.float64) + 0.0
            bits = v.view(np.int64)
            value = np.where(np.isnan(v), np.iinfo(np.int64).max, bits ^ ((bits >> 63) & np.int64(np.iinfo(np.int64).max)))
        elif pa.types.is_integer(kind) or pa.types.is_boolean(kind) or pa.types.is_temporal(kind):
            value = col.cast(pa.int32() if pa.types.is_date32(kind) or pa.types.is_time32(kind) else pa.int64()).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        elif level == "G2":
            raise TypeError(f"at G2 all keys must be of fixed width; {k} is {kind}")
        else:
            value = np.zeros(len(col), dtype=np.int64)
            value[:] = pc.rank(col, sort_keys="ascending", null_placement="at_start", tiebreaker="dense").to_numpy()
        lanes.append(value)
    return lanes


def _network(table: pa.Table, by: list[str], stages: list[tuple[int, int]], index: np.ndarray, level: str) -> pa.Table:
    """The rows after the given comparators, which look at keys and nothing else; places stay."""
    lanes = key_lanes(table, by, level)
    return moved(table, np.arange(table.num_rows), lambda cols: bitonic_lanes(lanes, cols, stages, index)[1], level)


def _sorted_task(table: pa.Table, by: list[str], level: str, run: int = 1, dealt: int = 1) -> pa.Table:
    """A task's rows in order: at G1 by a library sort, at G2 by the network of its length (a power of two).

    Rows come in sorted runs of ``run`` rows, ``dealt`` of which lie row by row in turn: the network only merges them.
    """
    if level == "G2":
        return _by_words(table, by, run, dealt)
    places = table.column(POS)
    out = table.take(pa.array(_order(table, by)))
    return out.set_column(out.schema.get_field_index(POS), pa.field(POS, pa.int64()), places)


def _by_words(table: pa.Table, by: list[str], run: int, dealt: int) -> pa.Table:
    """The network over rows packed in words: real or not and the keys in front, then columns that the keys do not hold in full."""
    n, kinds = table.num_rows, {f.name: f.type for f in table.schema}
    for c in [REAL, *(c for c in table.column_names if c != POS)]:
        check_fixed(c, kinds[c])
    lanes = key_lanes(table, by, "G2")
    fields = [(lanes[0].astype(np.uint64), 1)]
    for k, c in enumerate(by):
        whole = pa.types.is_floating(kinds[c])
        value = flip_sign(lanes[2 * k + 2].view(np.uint64), pa.int64()) if whole else flip_sign(raw_bits(table.column(c)), kinds[c])
        fields += [(lanes[2 * k + 1].astype(np.uint64), 1), (value, 64 if whole else width(kinds[c]))]
    keys = -(-sum(w for _, w in fields) // 64)
    held = [c for c in by if not pa.types.is_floating(kinds[c])]
    rest = [c for c in table.column_names if c not in (POS, REAL, *held)]
    for c in rest:
        fields += [(valid_bits(table.column(c)), 1), (raw_bits(table.column(c)), width(kinds[c]))]
    words = pack(fields, n)
    if dealt > 1:
        words = np.ascontiguousarray(words.reshape(len(words), n // dealt, dealt).transpose(0, 2, 1)).reshape(len(words), n)
    found = unpack(sort_words(words, keys, run), [w for _, w in fields])
    columns = {POS: table.column(POS), REAL: pa.array(found[0] == 0)}
    for k, c in enumerate([*by, *rest]):
        if c in rest and k < len(by):
            continue
        bits = found[2 * k + 2] if c in rest else flip_sign(found[2 * k + 2], kinds[c])
        columns[c] = from_raw(bits, found[2 * k + 1], kinds[c])
    return pa.table([columns[c] for c in table.column_names], schema=table.schema)


def with_tie(t: SteadyTable) -> SteadyTable:
    """The place as a column, in half a word where all places fit: at G2 it goes through the network with the keys."""
    short = t.size <= 1 << 31
    return replace(t, df=added(t.df, "_tie", T.IntegerType() if short else T.LongType(), lambda b: b.column(POS).cast(pa.int32() if short else pa.int64())))


def fixed_sort(t: SteadyTable, keys: list[str], method: str | None = None, seed: int | None = None, level: str = "G1") -> SteadyTable:
    """Rows in order of keys (nulls first), dummies last; rows of equal keys keep their order.

    Methods: columns (4 exchanges; of more blocks than that allows, columns of columns), bitonic (a comparator network in each block, and of blocks that merge
    and part), bitonic_striped (the network of all slots, 2 exchanges per doubling of blocks), bins (random bins under a secret seed, then a plain sort:
    what it shows is the order of rows in random places), native (plain orderBy, G0: its range borders follow the data).
    At G2 sorts within tasks are networks through which all columns go.
    """
    method = method or "columns"
    # The place at entry breaks ties, so all methods give the same rows in the same order.
    tied = with_tie(t)
    by = [*keys, "_tie"]
    t.trace.note("sort", method)
    if method == "columns":
        out = _columns(tied, by, level)
    elif method == "bitonic":
        out = _merge_split(tied, by, level)
    elif method == "bitonic_striped":
        out = _striped(tied, by, level)
    elif method in ("bins", "native"):
        if level == "G2":
            raise ValueError(f"no G2 form of the sort {method}")
        if method == "bins":
            from .shuffling import from_bins

            # Rows go to the sort from their bins; which of a bin's places they would take does not matter to it.
            out = from_bins(tied, secrets.randbits(62) if seed is None else seed, lambda mixed: _plain(replace(tied, df=mixed), by))
        else:
            out = _plain(tied, by)
    else:
        raise ValueError(f"no such sort: {method}")
    return replace(out, df=chosen(out.df, t.df.columns), n=t.n, sorted_by=tuple(keys))


def _plain(t: SteadyTable, by: list[str]) -> SteadyTable:
    ordered = t.df.orderBy(F.col(REAL).desc(), *[F.col(k).asc_nulls_first() for k in by]).drop(POS)
    numbered, n = number_rows(ordered)
    return replace(place(numbered, n, t.blocks, t.block_rows, t.trace, t.published, source=False), n=t.n)


def column_count(blocks: int, block_rows: int) -> int:
    """Columns into which so many blocks are cut: the most (a power of two) that leave each column 2 (columns - 1)^2 rows."""
    c = 1
    while 2 * c <= blocks and blocks // (2 * c) * block_rows >= 2 * (2 * c - 1) ** 2:
        c *= 2
    return c


def sort_exchanges(blocks: int, block_rows: int) -> int:
    """Exchanges of all rows that the column sort takes."""
    if blocks == 1:
        return 0
    c = column_count(blocks, block_rows)
    return 4 if c == blocks else 2 + 4 * sort_exchanges(blocks // c, block_rows)


def _columns(t: SteadyTable, by: list[str], level: str) -> SteadyTable:
    """One chain of exchanges and task-local sorts; kept once, at its end."""
    done = _sort_groups(t, by, np.zeros(1, dtype=np.int64), t.blocks, level)
    return replace(t, df=keep(map_blocks(done.df, lambda x: x, t.df.schema)))


def _sort_groups(t: SteadyTable, by: list[str], starts: np.ndarray, g: int, level: str) -> SteadyTable:
    """Sorts groups of ``g`` blocks that begin at the blocks ``starts``; all groups in the same stages, other blocks stay as they are."""
    p, b = t.blocks, t.block_rows
    group = np.full(p, -1, dtype=np.int64)
    for j in range(g):
        group[starts + j] = np.arange(len(starts))

    def local(then: Callable[[np.ndarray], np.ndarray] | None, run: int = 1) -> SteadyTable:
        """Sorts blocks (of groups of one block, or columns of one), and gives slot i of a group the place ``then(i)``."""

        def step(x: pa.Table) -> pa.Table:
            j = group[int(x.column(POS)[0].as_py()) // b]
            if j < 0:
                return x
            x = _sorted_task(x, by, level, run) if g == columns else x
            if then is None:
                return x
            base = starts[j] * b
            return x.set_column(x.schema.get_field_index(POS), pa.field(POS, pa.int64()), pa.array(then(x.column(POS).to_numpy() - base) + base))

        return replace(t, df=map_blocks(t.df, step, t.df.schema))

    columns = g
    if g == 1:
        return local(None)
    columns = column_count(g, b)
    r, rows = g // columns, g // columns * b
    each = (starts[:, None] + r * np.arange(columns)).reshape(-1)
    # Each column comes from dealing as runs of the sorted ones, one behind the other, and from the way back as such runs row by row in turn.
    part = rows // columns
    for name, run, then in (("deal", 1, lambda i: i % columns * rows + i // columns), ("undeal", part, lambda i: i % rows * columns + i // rows)):
        if r > 1:
            t = _sort_groups(t, by, each, r, level)
        t = local(then, run)
        t = replace(t, df=exchange(t.df, p, by_block(b), t.trace, name))
    if r > 1:
        # Columns shifted by half their length begin at blocks as well; the two outer halves are in place already.
        t = _sort_groups(t, by, each, r, level)
        between = (starts[:, None] + r // 2 + r * np.arange(columns - 1)).reshape(-1)
        return _sort_groups(t, by, between, r, level)
    outside = np.cumsum(group < 0) - 1 + len(starts) * (g + 1)

    def shift(x: pa.Table) -> pa.Table:
        block = int(x.column(POS)[0].as_py()) // b
        j = group[block]
        if j < 0:
            return x.append_column("_task", pa.array(np.full(x.num_rows, outside[block]), pa.int32()))
        x = _sorted_task(x, by, level, part, columns)
        task = j * (g + 1) + (x.column(POS).to_numpy() - starts[j] * b + b // 2) // b
        return x.append_column("_task", pa.array(task, pa.int32()))

    fields = T.StructType([*t.df.schema.fields, T.StructField("_task", T.IntegerType())])
    shifted = map_blocks(t.df, shift, fields)
    tasks = len(starts) * (g + 1) + int((group < 0).sum())
    met = exchange(shifted, tasks, lambda x: x.column("_task").to_numpy(), t.trace, "shift", drop=("_task",))
    within = group

    def last(x: pa.Table) -> pa.Table:
        return x if within[int(x.column(POS)[0].as_py()) // b] < 0 else _sorted_task(x, by, level, b // 2)

    done = map_blocks(met, last, t.df.schema)
    return replace(t, df=exchange(done, p, by_block(b), t.trace, "unshift"))


def _merge_split(t: SteadyTable, by: list[str], level: str) -> SteadyTable:
    """Bitonic network of blocks, each sorted by a network of its own: a comparator merges two sorted blocks and parts them low and high."""
    p, b = t.blocks, t.block_rows
    t.trace.note("network", schedule_hash("bitonic", p))
    t = replace(t, df=map_blocks(t.df, lambda x: _network(x, by, bitonic_stages(b), np.arange(b), level), t.df.schema))
    merge = [(4 * b, b >> k) for k in range(b.bit_length())]
    for stage, gap in bitonic_stages(p):
        block = F.floor(F.col(POS) / b)
        pair = F.floor(block / (2 * gap)) * gap + block % gap
        df = exchange(t.df, p // 2, pair, t.trace, f"pair {gap}")

        def part(x: pa.Table, stage=stage, gap=gap) -> pa.Table:
            low = int(x.column(POS)[0].as_py()) // b
            # One run up, one run down: what a comparator network merges in one stage.
            facing = x.take(pa.array(np.concatenate([np.arange(b), np.arange(2 * b - 1, b - 1, -1)])))
            done = _network(facing, by, merge, np.arange(2 * b), level)
            to_low = np.concatenate([np.arange(b) + low * b, np.arange(b) + (low + gap) * b])
            places = to_low if not low & stage else np.concatenate([to_low[b:], to_low[:b]])
            return done.set_column(done.schema.get_field_index(POS), pa.field(POS, pa.int64()), pa.array(places))

        t = replace(t, df=map_blocks(df, part, t.df.schema))
    return to_blocks(t)


def _striped(t: SteadyTable, by: list[str], level: str) -> SteadyTable:
    """The network of all slots; levels that link blocks run in stripes, the others in blocks."""
    p, b = t.blocks, t.block_rows
    n = p * b
    t.trace.note("network", schedule_hash("bitonic", n) if n <= 1 << 14 else n)

    def local(stages):
        def run(x: pa.Table) -> pa.Table:
            return _network(x, by, stages, x.column(POS).to_numpy(), level)

        return run

    t = replace(t, df=map_blocks(t.df, local(bitonic_stages(b) if p > 1 else bitonic_stages(n)), t.df.schema))
    stage = 2 * b
    while stage <= n:
        width = b // p

        def across(x: pa.Table, _first: int, stage=stage, width=width) -> pa.Table:
            levels = [(stage, gap // b * width) for gap in (stage >> k for k in range(1, stage.bit_length())) if gap >= b]
            return _network(x, by, levels, x.column(POS).to_numpy(), level)

        t = replace(t, df=through_stripes(t, across, "to_stripes"))
        t = to_blocks(t, then=local([(stage, b >> k) for k in range(1, b.bit_length())]))
        stage *= 2
    return replace(t, df=keep(t.df)) if p == 1 else t
