"""Random permutations: bins through a butterfly, labels, an offline form, and the plain one."""

from __future__ import annotations

import hashlib
import secrets
from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .layout import POS, REAL, SteadyTable, exchange, map_blocks, number_rows, place, to_blocks


class BinOverflow(Exception):
    """A bucket got more rows than it has slots: a public event of small chance, met by another seed."""


def random_words(seed: int, *what: int, n: int) -> np.ndarray:
    """n unsigned 64-bit numbers that nobody foretells without the seed: an extendable-output hash of the seed and what they are for."""
    key = b"".join(int(x).to_bytes(32, "little") for x in (seed, *what))
    return np.frombuffer(hashlib.shake_256(key).digest(8 * n), dtype="<u8")


def blind_shuffle(t: SteadyTable, seed: int | None = None, method: str = "bins", capacity: float = 2.0, tries: int = 8) -> SteadyTable:
    """All slots, dummies as well, in an order that depends on the seed and the size alone.

    Without a seed the driver draws a secret one at run time; given seeds are for tests and for games. bins: each slot draws a block; layer by layer tasks swap what is bound for the other half (or, of large blocks, for the
    other parts of up to 16), every message padded to capacity / 2 blocks (or that part of it). labels: sort by random labels. native: orderBy a hash of place and seed (G0).
    """
    seed = secrets.randbits(200) if seed is None else seed
    if method == "labels":
        from .sorting import fixed_sort

        digest = F.sha2(F.concat(F.lit(f"{seed:064x}:"), F.col(POS).cast("string")), 256)
        label = F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")
        # Dummies must mix in, so for the sort every slot counts as real.
        mixed = t.with_columns(_label=label, _was=F.col(REAL)).df.withColumn(REAL, F.lit(True))
        out = fixed_sort(replace(t, df=mixed), ["_label"])
        return replace(out, df=out.df.withColumn(REAL, F.col("_was")).drop("_label", "_was"), sorted_by=(), n=t.size)
    if method == "native":
        low = seed % (1 << 63)
        numbered, _ = number_rows(t.df.orderBy(F.xxhash64(F.col(POS), F.lit(low)), POS).drop(POS))
        return replace(place(numbered, t.size, t.blocks, t.block_rows, t.trace, t.published, source=False), sorted_by=())
    return from_bins(t, seed, lambda mixed: _placed(t, mixed), capacity, tries)


def from_bins(t: SteadyTable, seed: int, then: Callable[[DataFrame], SteadyTable], capacity: float = 2.0, tries: int = 8) -> SteadyTable:
    """What ``then``, which must run what it is given, makes of all slots in random bins, mixed within each; without places."""
    for k in range(tries):
        try:
            return then(_bins(t, seed + 1_000_003 * k, capacity))
        except Exception as e:
            if "BinOverflow" not in f"{type(e).__name__} {e}":
                raise
            t.trace.note("bin overflow", k)
    raise BinOverflow(f"{tries} seeds in a row")


#: Ways out of a task in a layer at most, and rows of a message at least that more than two ways leave it.
WAYS, WAY_ROWS = 16, 1 << 12


def bin_layers(blocks: int, block_rows: int) -> list[tuple[int, int]]:
    """(distance in blocks, ways) of each layer, from sizes alone."""
    out, layer = [], 1
    while layer < blocks:
        ways = min(WAYS, blocks // layer)
        while ways > 2 and block_rows // ways < WAY_ROWS:
            ways //= 2
        out.append((layer, ways))
        layer *= ways
    return out


def _placed(t: SteadyTable, mixed: DataFrame) -> SteadyTable:
    numbered, n = number_rows(mixed)
    # How many rows each block drew is random and does not follow from the data.
    out = place(numbered, n, t.blocks, t.block_rows, t.trace, t.published, source=False)
    return replace(out, n=t.size, sorted_by=())


def _bins(t: SteadyTable, seed: int, capacity: float) -> DataFrame:
    p, rows = t.blocks, t.block_rows
    slots = int(rows * capacity)
    fields = [*t.df.schema.fields, T.StructField("_to", T.IntegerType()), T.StructField("_at", T.IntegerType()), T.StructField("_go", T.IntegerType())]
    wide = T.StructType(fields)

    def draw(x: pa.Table) -> pa.Table:
        block = int(x.column(POS)[0].as_py()) // rows
        to = (random_words(seed, block, n=rows) % np.uint64(p)).astype(np.int32)
        here = np.full(rows, block, dtype=np.int32)
        return x.append_column("_to", pa.array(to)).append_column("_at", pa.array(here)).append_column("_go", pa.array(here))

    df = t.df
    for layer, ways in bin_layers(p, rows):

        def send(x: pa.Table, layer=layer, ways=ways) -> pa.Table:
            x = draw(x) if layer == 1 else x.filter(pa.compute.is_valid(x.column("_to")))
            at, others = int(x.column("_at")[0].as_py()), (ways - 1) * layer
            to = x.column("_to").to_numpy()
            go = (at & ~others | to & others).astype(np.int32)
            x = x.set_column(x.schema.get_field_index("_go"), "_go", pa.array(go))
            out = [x]
            for target in (at & ~others | k * layer for k in range(ways)):
                fill = slots // ways - int((go == target).sum())
                if fill < 0:
                    raise BinOverflow(f"task {at}, layer {layer}")
                if fill > 0:
                    cols = {f.name: pa.nulls(fill, f.type) for f in x.schema}
                    cols |= {"_go": pa.array(np.full(fill, target, np.int32)), "_at": pa.array(np.full(fill, at, np.int32)), POS: pa.array(np.full(fill, 1 << 62, np.int64)), REAL: pa.array(np.zeros(fill, bool))}
                    out.append(pa.table(cols).select(x.column_names))
            return pa.concat_tables([o.cast(x.schema) for o in out])

        sent = exchange(map_blocks(df, send, wide), p, F.col("_go"), t.trace, f"layer {layer}")
        df = sent.withColumn("_at", F.col("_go"))
    df = df.where(F.col("_to").isNotNull()) if p > 1 else map_blocks(df, draw, wide)

    def mix(x: pa.Table) -> pa.Table:
        block = int(x.column("_to")[0].as_py()) if x.num_rows else 0
        return x.take(pa.array(np.argsort(random_words(seed, block, 1, n=x.num_rows), kind="stable")))

    return map_blocks(df, mix, wide).drop("_to", "_at", "_go", POS)


def prepare_permutation(t: SteadyTable, seed: int | None = None, method: str = "bins") -> DataFrame:
    """Offline part: a stored permutation of a table's slots, (_pos, _new)."""
    own = replace(t, df=t.df.select(POS, REAL, F.col(POS).alias("_old")))
    return blind_shuffle(own, seed, method).df.select(F.col("_old").alias(POS), F.col(POS).alias("_new"))


def apply_permutation(t: SteadyTable, permutation: DataFrame) -> SteadyTable:
    """Online part: rows to their prepared places. Both sides meet by place, block by block."""
    from .join import zip_blocks

    met = zip_blocks(t, replace(t, df=permutation.withColumn(REAL, F.lit(True)).select(POS, REAL, "_new")))
    cols = t.columns
    return to_blocks(replace(met, df=met.df.select(F.col("_new").alias(POS), REAL, *cols), n=t.size, sorted_by=()), "permute", source=False)
