"""Exact dedup by a tree merge of sorted digest runs.

Every scan task digests its documents and sorts them into a run with one row per
digest: the smallest identifier, the number of copies and the runs it came from. Runs then
move in binomial rounds: in round r a task keeps the half of its run whose digests have its own r-th bit
and sends the other half to the task whose number differs in that bit alone (``fan_in`` 2; a base of
more exchanges that many parts a round). Runs travel as sorted blocks. What
arrives is merged as the runs it is: blocks are taken in order of their first digest, and what lies
before the next block's first digest is final, so a task holds a block of each run and no more.
One row per digest goes on, with the smallest identifier. After the last round each digest is in one
place; its row then goes back to each run that held it.

A digest that a third of all documents share is one row per run from the start, so no
task ever meets more than a few rows of it in a round. A digest only counts as
equal when the byte length and a second, independent 64-bit hash agree as well.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import materialise, tidy

#: Fixed value: the white space that makes texts equal when each run of it is one space.
SPACE_RUN = r"[\x20\x09-\x0D]+"
KEY = ["digest", "n_bytes", "second"]


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), SPACE_RUN, " ")


def digests(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """row_id, doc_id, digest, n_bytes, second of every row, read in one scan."""
    norm = normalised(F.col(text))
    return docs.select(
        F.monotonically_increasing_id().alias("row_id"),
        F.spark_partition_id().alias("task"),
        F.col(doc_id).cast("long").alias("doc_id"),
        F.unhex(F.sha2(norm, 256)).alias("digest"),
        F.octet_length(norm).cast("long").alias("n_bytes"),
        F.xxhash64(norm).alias("second"),
    )


RUN = pa.schema([("digest", pa.binary()), ("n_bytes", pa.int64()), ("second", pa.int64()), ("keep_id", pa.int64()), ("keep_row", pa.int64()), ("copies", pa.int64()), ("runs", pa.list_(pa.int32()))])


def _lanes(t: pa.Table) -> np.ndarray:
    """Digests, lengths and second hashes as rows of unsigned numbers whose order is that of runs."""
    raw = t.column("digest").combine_chunks()
    raw = raw.cast(pa.binary(32)) if raw.type != pa.binary(32) else raw
    own = np.frombuffer(raw.buffers()[1], dtype=">u8")[4 * raw.offset : 4 * (raw.offset + len(raw))].reshape(-1, 4)
    rest = [t.column(c).combine_chunks().to_numpy().astype(np.int64).view(np.uint64) for c in ("n_bytes", "second")]
    return np.column_stack([own.astype(np.uint64), *rest])


def _order(lanes: np.ndarray) -> np.ndarray:
    """Order of concatenated sorted runs: a stable sort by the first lane merges runs as it finds them; the other lanes only decide its ties."""
    by = np.argsort(lanes[:, 0], kind="stable")
    tied = np.flatnonzero(lanes[by[1:], 0] == lanes[by[:-1], 0])
    if len(tied) and (lanes[by[tied]] != lanes[by[tied + 1]]).any():
        by = np.lexsort(lanes.T[::-1])
    return by


def _fold(t: pa.Table, lanes: np.ndarray) -> pa.Table:
    """One row per digest of a sorted table: first identifier (nulls last), then first row; summed count, joined runs."""
    start = np.flatnonzero(np.concatenate([[True], (lanes[1:] != lanes[:-1]).any(axis=1)]))
    if len(start) == len(lanes):
        return t
    big = np.iinfo(np.int64).max
    null = t.column("keep_id").is_null().to_numpy(zero_copy_only=False)
    ids = np.where(null, big, t.column("keep_id").fill_null(big).to_numpy())
    of = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(lanes))))
    first = np.lexsort((t.column("keep_row").to_numpy(), ids, null, of))[start]
    lists = t.column("runs").combine_chunks()
    offsets = lists.offsets.to_numpy()
    ends = np.append(start, t.num_rows)
    best = t.take(pa.array(first))
    cols = {c: best.column(c) for c in t.column_names}
    cols["copies"] = pa.array(np.add.reduceat(t.column("copies").to_numpy(), start))
    cols["runs"] = pa.ListArray.from_arrays(pa.array(offsets[ends] - offsets[0], pa.int32()), lists.flatten())
    return pa.table(cols).cast(RUN)


class Merge:
    """Merges blocks of sorted runs that come in order of their first digests; gives what is final, in order."""

    def __init__(self, at_once: int) -> None:
        self.held: list[pa.Table] = []
        self.rows, self.at_once, self.limit = 0, at_once, at_once

    def add(self, block: pa.Table) -> pa.Table | None:
        """Takes a block in; once enough is held, gives what lies before this block's first digest."""
        done = None
        if self.rows >= self.limit:
            done = self._upto(block.column("digest")[0].as_py())
            # What stays is one block of each run; waiting for as much again keeps the work in proportion.
            self.limit = self.at_once + 2 * self.rows
        self.held.append(block)
        self.rows += block.num_rows
        return done

    def _upto(self, digest: bytes | None) -> pa.Table | None:
        if not self.held:
            return None
        t = pa.concat_tables(self.held).combine_chunks()
        lanes = _lanes(t)
        by = _order(lanes)
        t = _fold(t.take(pa.array(by)).combine_chunks(), lanes[by])
        cut = t.num_rows
        if digest is not None:
            lanes = _lanes(t)
            bar = np.frombuffer(digest, dtype=">u8").astype(np.uint64)
            less, equal = np.zeros(t.num_rows, dtype=bool), np.ones(t.num_rows, dtype=bool)
            for k in range(4):
                less |= equal & (lanes[:, k] < bar[k])
                equal &= lanes[:, k] == bar[k]
            cut = int(less.sum())
        rest = t.slice(cut).combine_chunks()
        self.held, self.rows = [rest] if rest.num_rows else [], rest.num_rows
        return t.slice(0, cut).combine_chunks() if cut else None

    def end(self) -> pa.Table | None:
        return self._upto(None)


BLOCKS = "at int, head binary, data binary"
ROWS = "digest binary, n_bytes long, second long, keep_id long, keep_row long, copies long, runs array<int>"


def _leaf(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """A scan task's sorted rows as blocks of one run."""
    for b in batches:
        if b.num_rows:
            yield pa.table(dict(zip(RUN.names, b.columns, strict=True))).cast(RUN)


def _arrived(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    for b in batches:
        for x in b.column(2):
            yield pa.ipc.open_stream(x.as_buffer()).read_all()


def _round(r: int | None, fan_in: int, block_rows: int, leaf: bool):
    """Merges what a task holds or got; sends the parts on as blocks of runs, or (``r`` None) gives the rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = None

        def blocks(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            nonlocal at
            for b in it:
                if b.num_rows:
                    at = b.column(0)[0].as_py()
                    yield b.drop_columns(["at"]) if leaf else b

        merge = Merge(block_rows)
        waiting: dict[int, list[pa.Table]] = {}

        def send(target: int) -> pa.RecordBatch:
            t = pa.concat_tables(waiting.pop(target)).combine_chunks()
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, t.schema) as w:
                w.write_table(t)
            return pa.RecordBatch.from_arrays([pa.array([target], pa.int32()), pa.array([t.column("digest")[0].as_py()], pa.binary()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["at", "head", "data"])

        def out(t: pa.Table | None) -> Iterator[pa.RecordBatch]:
            if t is None or not t.num_rows:
                return
            if r is None:
                yield from t.to_batches()
                return
            unit = fan_in**r
            own = at // unit % fan_in
            # Digits of a task's number come from the low end of the digest's last lane, the order of runs from its first.
            digit = ((_lanes(t)[:, 3] // np.uint64(unit)) % np.uint64(fan_in)).astype(np.int64)
            for d in np.unique(digit).tolist():
                target = at + (d - own) * unit
                waiting.setdefault(target, []).append(t.filter(pa.array(digit == d)))
                if sum(x.num_rows for x in waiting[target]) >= block_rows:
                    yield send(target)

        for block in (_leaf if leaf else _arrived)(blocks(batches)):
            yield from out(merge.add(block))
        yield from out(merge.end())
        for target in list(waiting):
            yield send(target)

    return run


def _rounds(rows: int, fan_in: int, per_task: int) -> int:
    k = 1 if fan_in > 2 else 3
    while fan_in**k * per_task < rows:
        k += 1
    return k


def exact_groups(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", fan_in: int = 2, rows_per_task: int = 1_000_000, block_rows: int = 1 << 16) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256, row_id.

    Null text counts as empty. Of rows that repeat the smallest id of a group one stays.
    Null ids come after all others; a group of nothing else has a null keep_id. An empty
    table gives no rows. Other columns of ``docs`` play no part.
    """
    found = materialise(digests(docs, text, doc_id), "digests")
    rounds = _rounds(found.count(), fan_in, rows_per_task)
    tasks = fan_in**rounds
    found = found.withColumn("run", F.pmod("task", F.lit(tasks)).cast("int"))
    rows = found.select(
        F.col("run").alias("at"), *KEY, F.col("doc_id").alias("keep_id"), F.col("row_id").alias("keep_row"),
        F.lit(1).cast("long").alias("copies"), F.array("run").alias("runs"),
    )
    # Whole scan tasks of one number are put together by AQE or not: each sorted stretch of a number is a run.
    now = rows.sortWithinPartitions("at", *KEY[:1], "n_bytes", "second").mapInArrow(tidy(_by_number(_round(0, fan_in, block_rows, True))), BLOCKS)
    for r in range(rounds):
        moved = now.repartitionById(tasks, F.col("at")).sortWithinPartitions("head")
        last = r == rounds - 1
        now = moved.mapInArrow(tidy(_round(None if last else r + 1, fan_in, block_rows, False)), ROWS if last else BLOCKS)
    told = now.select(*KEY, "keep_id", "keep_row", F.col("copies").alias("group_size"), F.explode(F.array_distinct("runs")).alias("run"))
    out = found.join(told, ["run", *KEY], "inner")
    return out.select(
        "doc_id", "keep_id", "group_size", (F.col("row_id") == F.col("keep_row")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"), "row_id", "second",
    )


def _by_number(run):
    """Runs a task's function over each stretch of rows of one number."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.RecordBatch | None = None
        source = iter(batches)

        def stretch() -> Iterator[pa.RecordBatch]:
            nonlocal held
            number = held.column(0)[0].as_py()
            while held is not None:
                own = held.column(0).to_numpy() == number
                n = int(own.sum())
                if n:
                    yield held.slice(0, n)
                if n < held.num_rows:
                    held = held.slice(n)
                    return
                held = next((b for b in source if b.num_rows), None)

        held = next((b for b in source if b.num_rows), None)
        while held is not None:
            yield from run(stretch())

    return each


#: The most dropped rows that are sent to all tasks; of more, both sides are shuffled.
MOST_SENT = 500_000


def drop_copies(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", most_sent: int = MOST_SENT, **how) -> DataFrame:
    """``docs`` without exact copies: of each group one row with the smallest id stays.

    All columns are kept. Rows that repeat an id and its text are copies as well. Only what goes is looked up, so texts are
    not shuffled while the rows to drop are few enough to send.
    """
    groups = materialise(exact_groups(docs, text, doc_id, **how), "groups")
    name = ["doc_id", "second", "text_sha256"]
    kept, gone = (groups.where(c).select(*name) for c in ("kept", "NOT kept"))
    # An id that stays may have further rows of the same text: one of these must stay.
    same = lambda a, b: a["doc_id"].eqNullSafe(b["doc_id"]) & (a["text_sha256"] == b["text_sha256"])
    repeats = groups.where(F.col("doc_id").eqNullSafe(F.col("keep_id")) & ~F.col("kept")).select(*name).distinct()
    gone = gone.join(repeats, same(gone, repeats), "left_anti").distinct()
    gone = materialise(gone.select(F.col("doc_id").alias("__sf_id"), F.col("second").alias("__sf_second"), F.unhex("text_sha256").alias("__sf_sha")), "gone")
    norm = normalised(F.col(f"`{text}`"))
    marked = docs.withColumn("__sf_id", F.col(f"`{doc_id}`").cast("long")).withColumn("__sf_second", F.xxhash64(norm)).withColumn("__sf_sha", F.unhex(F.sha2(norm, 256)))
    met = marked["__sf_id"].eqNullSafe(gone["__sf_id"]) & (marked["__sf_second"] == gone["__sf_second"]) & (marked["__sf_sha"] == gone["__sf_sha"])
    left = marked.join(F.broadcast(gone) if gone.count() <= most_sent else gone.hint("merge"), met, "left_anti")
    if repeats.limit(1).count():
        left = left.dropDuplicates(["__sf_id", "__sf_sha"])
    return left.select(*[F.col(f"`{c}`") for c in docs.columns])


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return exact_groups(docs).drop("row_id", "second")


OP2_SQL = r"""
WITH d AS (
  SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
)
SELECT doc_id, min(doc_id) OVER (PARTITION BY text_sha256) AS keep_id,
       CAST(count(*) OVER (PARTITION BY text_sha256) AS BIGINT) AS group_size,
       doc_id = min(doc_id) OVER (PARTITION BY text_sha256) AS kept, text_sha256
FROM d
"""
