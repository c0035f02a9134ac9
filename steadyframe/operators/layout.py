"""Tables in fixed-size positional blocks, and the moves between layouts.

Guarantee levels. G0: right answers only (plain Catalyst plans). G1: stages, tasks, rows per task and rows per (source, target) of each
exchange are functions of public sizes. G2: G1, and inside a task the slots that a network touches are fixed by
sizes. Instruction-level constancy (no data-dependent timing or cache lines) is out of reach of Python and Spark and is
never claimed. The driver and the inside of an executor are trusted at G1; payload is gathered by an index that the network
has moved, so it is at G1 as well unless all columns go through the network (``level='G2'``).
"""

from __future__ import annotations

import hashlib
import os
import tempfile
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions.nets import pow2

POS, REAL = "_pos", "_real"


class Trace:
    """What an observer of the cluster sees of each step; recorded in full only when ``measure`` is set."""

    def __init__(self, measure: bool = False) -> None:
        self.measure, self.steps = measure, []

    def note(self, *what) -> None:
        self.steps.append(tuple(what))

    def digest(self) -> str:
        return hashlib.sha256(repr(self.steps).encode()).hexdigest()


@dataclass
class SteadyTable:
    """``n`` rows at places 0..n-1 of ``blocks`` blocks of ``block_rows``; the rest, and rows with _real false, are dummies."""

    df: DataFrame
    n: int
    blocks: int
    block_rows: int
    trace: Trace = field(default_factory=Trace)
    sorted_by: tuple[str, ...] = ()
    published: tuple[tuple[str, int], ...] = ()
    #: Of a table whose slots are made on demand: its df, and a function that makes the real rows of the first so many slots and no dummies.
    made: tuple[DataFrame, Callable[[int], DataFrame]] | None = None

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    @property
    def size(self) -> int:
        return self.blocks * self.block_rows

    @property
    def columns(self) -> list[str]:
        return [c for c in self.df.columns if c not in (POS, REAL)]

    def rows(self, real_only: bool = True) -> DataFrame:
        """The rows, without dummies unless asked for: this is where secrets leave the padded form."""
        if real_only and self.made and self.made[0] is self.df:
            return self.made[1](self.n)
        df = self.df.where(F.col(POS) < self.n)
        return df.where(REAL).drop(POS, REAL) if real_only else df

    def with_columns(self, **cols: Column) -> SteadyTable:
        """Row-local columns, which keep the layout."""
        return replace(self, df=self.df.withColumns(cols))

    def select(self, *cols: str) -> SteadyTable:
        return replace(self, df=chosen(self.df, [POS, REAL, *cols]))

    def renamed(self, **names: str) -> SteadyTable:
        return replace(self, df=self.df.withColumnsRenamed(names), sorted_by=tuple(names.get(c, c) for c in self.sorted_by))

    def publish(self, what: str, size: int) -> SteadyTable:
        return replace(self, published=(*self.published, (what, int(size))))

    def cut(self, n: int) -> SteadyTable:
        """The first n rows."""
        return replace(self, n=n)


#: Rows of a chunk: so many go through Spark as one binary value where only Python tasks read them.
CHUNK_ROWS = 1 << 16


def _chunk(table: pa.Table, compression: str | None = None) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression=compression)) as out:
        out.write_table(table)
    return sink.getvalue().to_pybytes()


def whole(found: list[pa.RecordBatch]) -> pa.Table:
    """Batches as one table, whichever of them were said to be without nulls."""
    return pa.Table.from_batches([pa.RecordBatch.from_arrays(b.columns, names=b.schema.names) for b in found])


def _unpacked(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for x in b.column(b.num_columns - 1):
            yield from pa.ipc.open_stream(x.as_buffer()).read_all().to_batches(BATCH_ROWS)


def from_tasks(base: DataFrame, run: Callable, schema: T.StructType) -> DataFrame:
    """``base`` through ``run``, and a note of that: a Python step to come runs in the same task without a detour over Spark's rows."""
    # Dummies have nulls in columns that had none.
    df = base.mapInArrow(run, T.StructType([T.StructField(f.name, f.dataType) for f in schema]))
    df._steady = (base, run)
    return df


def source_of(df: DataFrame) -> tuple[DataFrame, Callable]:
    return df.__dict__.get("_steady") or (df, iter)


def _from_chunks(chunks: DataFrame, schema: T.StructType) -> DataFrame:
    return from_tasks(chunks, _unpacked, schema)


def chosen(df: DataFrame, names: list[str]) -> DataFrame:
    """Some columns of a frame, which stays in chunks if it is."""
    base, rows = source_of(df)
    if base is df or any(not isinstance(c, str) for c in names):
        return df.select(*names)

    def run(batches):
        return (b.select(names) for b in rows(batches))

    return from_tasks(base, run, T.StructType([df.schema[c] for c in names]))


def keep(df: DataFrame) -> DataFrame:
    """Written to the checkpoint folder that executors share, in compressed chunks: passes to come read it, and its lineage ends here.

    A lost executor costs its running tasks and no more. The folder is the session's; a local one is set only where there is none.
    """
    spark = df.sparkSession
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        root = spark.conf.get("spark.checkpoint.dir", None)
        if not root:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
            root = os.path.join(tempfile.gettempdir(), "steadyframe-checkpoints")
        spark.sparkContext.setCheckpointDir(root)
    base, rows = source_of(df)

    def run(batches):
        found, n = [], 0
        for b in rows(batches):
            found.append(b)
            n += b.num_rows
            if n >= CHUNK_ROWS:
                yield _one_chunk(found)
                found, n = [], 0
        if n:
            yield _one_chunk(found)

    return _from_chunks(base.mapInArrow(run, "data binary").checkpoint(eager=True), df.schema)


def _one_chunk(found: list[pa.RecordBatch]) -> pa.RecordBatch:
    data = _chunk(whole(found).combine_chunks(), "lz4")
    return pa.RecordBatch.from_arrays([pa.array([data], pa.binary())], names=["data"])


#: Rows of a block at most: what one Python task holds.
BLOCK_ROWS = 1 << 22
#: Rows below which a table is not cut further, and blocks of a table that one block of full size would hold.
FEW_ROWS, FEW_BLOCKS = 1 << 11, 16


def rows_for(n: int, blocks: int) -> int:
    """Rows of each of so many blocks for n rows: a power of two, and at least one for each stripe. Never more than twice what n needs, once n is."""
    return max(pow2(-(-max(n, 1) // blocks)), blocks, 8)


def shape(n: int, parallelism: int, block_rows: int = BLOCK_ROWS) -> tuple[int, int]:
    """(blocks, rows of each) for n rows, from public numbers alone."""
    small = min(1 << (max(1, parallelism).bit_length() - 1), pow2(-(-max(n, 1) // FEW_ROWS)), FEW_BLOCKS)
    blocks = max(small, pow2(-(-max(n, 1) // block_rows)))
    return blocks, rows_for(n, blocks)


def shape_for(spark: SparkSession, n: int, block_rows: int = BLOCK_ROWS) -> tuple[int, int]:
    """The shape of n rows on this cluster."""
    return shape(n, spark.sparkContext.defaultParallelism, block_rows)


def number_rows(df: DataFrame) -> tuple[DataFrame, int]:
    """Adds _pos in the present order of rows, without sorting: counts per task, then offsets."""
    marked = keep(df.withColumn("_mid", F.monotonically_increasing_id()))
    counts = {r["t"]: r["n"] for r in marked.groupBy(F.shiftright("_mid", 33).alias("t")).agg(F.count("*").alias("n")).collect()}
    tasks = max(counts, default=0) + 1
    before = np.concatenate([[0], np.cumsum([counts.get(t, 0) for t in range(tasks)])]).tolist()
    offset = F.element_at(F.lit(before[:-1]).cast("array<long>"), (F.shiftright("_mid", 33) + 1).cast("int"))
    return marked.withColumn(POS, offset + F.col("_mid").bitwiseAND(F.lit((1 << 33) - 1))).drop("_mid"), int(before[-1])


def load(df: DataFrame, order_by: list[str] | None = None, blocks: int | None = None, block_rows: int | None = None, trace: Trace | None = None, real: str | None = None) -> SteadyTable:
    """A table in blocks, in the order given or as it comes; ``real`` names a column that says which rows are no dummies."""
    spark = df.sparkSession
    clash = {POS, REAL, "_mid", "_goes_to"} & set(df.columns)
    if clash:
        raise ValueError(f"reserved column names: {sorted(clash)}")
    numbered, n = number_rows(df.orderBy(*order_by) if order_by else df)
    b, rows = shape_for(spark, n)
    b, rows = blocks or b, block_rows or (rows if not blocks else rows_for(n, blocks))
    if b * rows < n:
        raise ValueError("blocks are too small for the rows")
    numbered = numbered.withColumn(REAL, F.coalesce(F.col(real), F.lit(False)) if real else F.lit(True))
    numbered = numbered.drop(real) if real else numbered
    return place(numbered, n, b, rows, trace or Trace(), source=False)


def place(df: DataFrame, n: int, blocks: int, block_rows: int, trace: Trace, published: tuple = (), source: bool = True) -> SteadyTable:
    """Rows with _pos below n into blocks; missing places become dummies.

    ``source`` False leaves out of the trace which task a row comes from: for input as it lies in files, and for rows in secret random order.
    """
    spark = df.sparkSession
    cols = [POS, REAL, *[c for c in df.columns if c not in (POS, REAL)]]
    trace.note("blocks", blocks, block_rows)
    if 0 < n and blocks <= HOP_TASKS:
        sent = exchange(chosen(df, cols), blocks, by_block(block_rows), trace, "place", source)
        return SteadyTable(keep(_filled(sent, n, block_rows)), n, blocks, block_rows, trace, (), published)
    fill = spark.range(n, blocks * block_rows).select(F.col("id").alias(POS), F.lit(False).alias(REAL), *[F.lit(None).cast(df.schema[c].dataType).alias(c) for c in cols[2:]])
    full = df.select(*cols).unionByName(fill)
    t = SteadyTable(full, n, blocks, block_rows, trace, (), published)
    return to_blocks(t, "place", source=source)


def _filled(df: DataFrame, n: int, block_rows: int) -> DataFrame:
    """Blocks with their dummies: the places from n on, which nobody sends."""
    base, rows = source_of(df)
    zone = df.sparkSession.conf.get("spark.sql.session.timeZone")
    kinds = pa.schema([f.with_type(pa.timestamp("us", zone)) if pa.types.is_timestamp(f.type) and f.type.tz else f for f in to_arrow_schema(df.schema)])

    def run(batches):
        found = [b for b in rows(batches) if b.num_rows]
        block = TaskContext.get().partitionId()
        if found:
            table = in_order(whole(found))
            found.clear()
            yield from block_batches(table)
            schema = table.schema
        else:
            schema = kinds
        for lo in range(max(n, block * block_rows), (block + 1) * block_rows, CHUNK_ROWS):
            hi = min(lo + CHUNK_ROWS, (block + 1) * block_rows)
            known = {POS: pa.array(np.arange(lo, hi)), REAL: pa.array(np.zeros(hi - lo, dtype=bool))}
            yield pa.RecordBatch.from_arrays([known[f.name] if f.name in known else pa.nulls(hi - lo, f.type) for f in schema], names=schema.names)

    return from_tasks(base, run, df.schema)


def blanked(table: pa.Table, index: np.ndarray, live: np.ndarray) -> pa.Table:
    """Rows gathered by an index, where ``live``; the others are dummies and carry no values. Places stay."""
    out = table.take(pa.array(index, mask=~live))
    out = out.set_column(out.schema.get_field_index(POS), pa.field(POS, pa.int64()), table.column(POS))
    return out.set_column(out.schema.get_field_index(REAL), pa.field(REAL, pa.bool_()), pa.array(live))


def added(df: DataFrame, name: str, kind: T.DataType, function: Callable[[pa.RecordBatch], pa.Array]) -> DataFrame:
    """A column made batch by batch of a frame, which stays in chunks if it is."""
    base, rows = source_of(df)

    def run(batches):
        return (b.append_column(name, function(b)) for b in rows(batches))

    return from_tasks(base, run, T.StructType([*df.schema.fields, T.StructField(name, kind)]))


def in_order(table: pa.Table) -> pa.Table:
    table = table.combine_chunks()
    at = table.column(POS).to_numpy()
    if (np.diff(at) > 0).all():
        return table
    low, n = int(at.min()), len(at)
    if int(at.max()) - low + 1 == n:
        # A whole block: each row's place says where it goes.
        order = np.full(n, -1, dtype=np.int64)
        order[at - low] = np.arange(n)
        if (order >= 0).all():
            return table.take(pa.array(order))
    return table.take(pc.sort_indices(table, sort_keys=[(POS, "ascending")]))


#: Rows that go from a Python task to Spark at a time: what caches hold.
BATCH_ROWS = 1 << 14


def block_batches(table: pa.Table) -> list[pa.RecordBatch]:
    return table.combine_chunks().to_batches(BATCH_ROWS)


def map_blocks(df: DataFrame, function: Callable[[pa.Table], pa.Table], schema: T.StructType) -> DataFrame:
    """Each task's rows as one Arrow table, in order of place; the function sees one block or stripe."""

    base, rows = source_of(df)

    def run(batches):
        found = [b for b in rows(batches) if b.num_rows]
        if found:
            table = function(in_order(whole(found)))
            found.clear()
            yield from block_batches(table)

    return from_tasks(base, run, schema)


#: Tasks beyond which rows go over a middle task, so that each task sends to about the square root of all and not to all.
HOP_TASKS = 1 << 14


#: A task's rows are dealt out so many at a time: a block, or less where a task has rows as they lie in files.
DEAL_ROWS = BLOCK_ROWS


def chunks_for(df: DataFrame, target: Callable[[pa.Table], np.ndarray], drop: list[str] | None = None) -> DataFrame:
    """A task's rows in chunks, each for one other task: its number, how many rows, and the rows."""
    base, rows = source_of(df)
    drop = drop or []

    def deal(found: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = whole(found)
        found.clear()
        to = target(table).astype(np.uint16)
        table = table.drop_columns(drop).combine_chunks()
        if (to[1:] < to[:-1]).any():
            order = np.argsort(to, kind="stable")
            table, to = table.take(pa.array(order)), to[order]
        ends = np.flatnonzero(np.append(to[1:] != to[:-1], True)) + 1
        for lo, hi in zip([0, *ends[:-1].tolist()], ends.tolist(), strict=True):
            for at in range(lo, hi, CHUNK_ROWS):
                part = table.slice(at, min(CHUNK_ROWS, hi - at))
                yield pa.RecordBatch.from_arrays([pa.array([to[at]], pa.int32()), pa.array([part.num_rows], pa.int64()), pa.array([_chunk(part)], pa.binary())], names=["_goes_to", "_n", "data"])

    def run(batches):
        found, n = [], 0
        for b in rows(batches):
            found.append(b)
            n += b.num_rows
            if n >= DEAL_ROWS:
                yield from deal(found)
                n = 0
        if n:
            yield from deal(found)

    return base.mapInArrow(run, "_goes_to int, _n long, data binary")


def send_chunks(chunks: DataFrame, tasks: int, trace: Trace, name: str, source: bool = True) -> DataFrame:
    """Chunks to the tasks that they are for; how many rows go where is noted."""
    if trace.measure:
        own = F.spark_partition_id() if source else F.lit(-1)
        seen = chunks.select(own.alias("s"), F.col("_goes_to").alias("t"), "_n").groupBy("s", "t").agg(F.sum("_n").alias("n")).collect()
        trace.note(name, tasks, tuple(sorted((r["s"], r["t"], r["n"]) for r in seen)))
    else:
        trace.note(name, tasks)
    return chunks.repartitionById(tasks, F.col("_goes_to")).drop("_goes_to", "_n")


def exchange(
    df: DataFrame, tasks: int, target: Column | Callable[[pa.Table], np.ndarray], trace: Trace, name: str, source: bool = True, hop_tasks: int | None = None, drop: tuple[str, ...] = (),
) -> DataFrame:
    """Rows to the task with the given number, without the columns ``drop``; what goes where is noted.

    The target is a column, or a function of a task's rows, which then go in chunks.

    Beyond ``hop_tasks`` in two hops: a row from task s for task t first goes to the task that has t's high digit and s's low
    one, in base about the root of the number of tasks. Each hop is fixed by s and t.
    """
    if callable(target) and not isinstance(target, Column):
        if tasks <= (HOP_TASKS if hop_tasks is None else hop_tasks):
            schema = T.StructType([f for f in df.schema if f.name not in drop])
            return _from_chunks(send_chunks(chunks_for(df, target, list(drop)), tasks, trace, name, source), schema)
        base, rows = source_of(df)

        def told(batches):
            return (b.append_column("_goes_to", pa.array(target(pa.Table.from_batches([b])), pa.int32())) for b in rows(batches))

        df = base.mapInArrow(told, T.StructType([*df.schema.fields, T.StructField("_goes_to", T.IntegerType())])).drop(*drop)
    else:
        df = df.withColumn("_goes_to", target.cast("int")).drop(*drop)
    if tasks > (HOP_TASKS if hop_tasks is None else hop_tasks):
        width = 1 << ((tasks - 1).bit_length() + 1) // 2
        middle = F.floor(F.col("_goes_to") / width) * width + F.pmod(F.spark_partition_id(), F.lit(width))
        df = _sent(df.withColumn("_mid", middle.cast("int")), -(-tasks // width) * width, "_mid", trace, f"{name} hop", source).drop("_mid")
    return _sent(df, tasks, "_goes_to", trace, name, source).drop("_goes_to")


def _sent(df: DataFrame, tasks: int, target: str, trace: Trace, name: str, source: bool) -> DataFrame:
    if trace.measure:
        own = F.spark_partition_id() if source else F.lit(-1)
        seen = df.select(own.alias("s"), F.col(target).alias("t")).groupBy("s", "t").agg(F.count("*").alias("n")).collect()
        trace.note(name, tasks, tuple(sorted((r["s"], r["t"], r["n"]) for r in seen)))
    else:
        trace.note(name, tasks)
    return df.repartitionById(tasks, F.col(target))


def by_block(block_rows: int) -> Callable[[pa.Table], np.ndarray]:
    """The exchange target of rows that go to the blocks of their places."""
    return lambda x: x.column(POS).to_numpy() // block_rows


def to_blocks(t: SteadyTable, name: str = "to_blocks", then: Callable[[pa.Table], pa.Table] | None = None, schema: T.StructType | None = None, source: bool = True) -> SteadyTable:
    """Places back into blocks, each block through ``then`` on the way to where it is kept."""
    df = exchange(t.df, t.blocks, by_block(t.block_rows), t.trace, name, source)
    return replace(t, df=keep(map_blocks(df, then or (lambda x: x), schema or df.schema)))


def through_stripes(t: SteadyTable, function: Callable[[pa.Table, int], pa.Table], name: str) -> DataFrame:
    """Runs a function on offset stripes: task i has offsets from i * width of every block, as (blocks, offsets)."""
    width = t.block_rows // t.blocks
    low, blocks = t.block_rows, t.blocks

    def stripe(x: pa.Table) -> pa.Table:
        place_of = x.column(POS).to_numpy()
        return function(x, int(place_of[0] % low) // width * width)

    df = exchange(t.df, blocks, lambda x: x.column(POS).to_numpy() % low // width, t.trace, name)
    return map_blocks(df, stripe, df.schema)


def with_index(table: pa.Table, index: np.ndarray, places: np.ndarray | None = None) -> pa.Table:
    """Rows gathered by an index that a network has moved; places stay where they are."""
    where = table.column(POS) if places is None else pa.array(places, pa.int64())
    out = table.take(pa.array(index))
    return out.set_column(out.schema.get_field_index(POS), pa.field(POS, pa.int64()), where)


def resize(t: SteadyTable, n: int, block_rows: int) -> SteadyTable:
    """The same rows in blocks of another size; n is the new public row count."""
    if block_rows == t.block_rows and n == t.n:
        return t
    if block_rows == t.block_rows:
        return replace(t, n=n)
    size = t.blocks * block_rows
    kept = t.df.where(F.col(POS) < min(size, t.size))
    return replace(place(kept, min(size, t.size), t.blocks, block_rows, t.trace, t.published), n=n)


def stack(a: SteadyTable, b: SteadyTable) -> SteadyTable:
    """Rows of a, then those of b; ``_tid`` tells them apart. Columns that only one has are null in the other."""
    left = a.df.where(F.col(POS) < a.n).withColumn("_tid", F.lit(0).cast("byte"))
    right = b.df.where(F.col(POS) < b.n).withColumn(POS, F.col(POS) + a.n).withColumn("_tid", F.lit(1).cast("byte"))
    n = a.n + b.n
    blocks, rows = shape_for(a.spark, n)
    blocks = max(a.blocks, b.blocks, blocks)
    rows = rows_for(n, blocks)
    return place(left.unionByName(right, allowMissingColumns=True), n, blocks, rows, a.trace, (*a.published, *b.published))
