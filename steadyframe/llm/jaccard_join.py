"""N-gram Jaccard join as a blocked sparse product of the document by shingle incidence.

Rows of the incidence matrix are classes of documents with equal shingle sets, columns are
5-word shingles. Of each row only the first ``n - ceil(t n) + 1`` entries are kept, in one order of all shingles; shingles found
frequent are put last in the order, which affects cost and not the result. Entries are dealt to blocks by column. A block
task multiplies its part: for each pair of rows that share columns it accumulates in how many. Counts of all blocks are added up, and
a pair is discarded when its count is below what the sizes of the two sets demand: two linked sets share at least
``o = ceil(t (n + m) / (1 + t))`` shingles, of which at most ``max(n - p, m - m')`` can lie behind the kept entries p and m'.

A column of more than ``wide`` rows is not multiplied out, for its pairs would be quadratic in a group of copies. It gives the pairs of each row with one
leader (drawn by one of ``ORDERS`` orders of rows, so that a large group meets several) and is kept as a posting; what a pair may share in such
columns is taken off its bound. Two rounds before that only count: columns of more than ``wide`` rows join the frequent
shingles, and documents choose their first ones anew.

Pairs that parity sketches of the sets rule out (a bound that no link fails) are dropped. The others are
verified exactly: the sets of both sides meet in one task, and a pair is dropped as soon as the sizes rule it out. Linked rows are joined to components. A posting
whose rows are in one component by then needs no more work; the rows of the others meet with their sketches, in tasks of bounded
size, and those pairs between different components that sketches allow go through the same verification. So no link between components
is lost, and a group of k near copies gives about k pairs, not k squared.

A class goes by a 64-bit key. Each set has a second, independent 64-bit number; classes whose keys are equal and whose second numbers
are not are looked for in a pass over all rows, and take their second number as key. So equal keys mean equal 128-bit digests.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytewords import mix, set_keys, shingle_sets, text_slices
from .components import connected, merged
from .shared import hot_keys, join_hot, materialise, tidy

U64 = np.uint64
#: Orders of rows from which wide columns draw their leaders.
ORDERS = 16


#: Parts in which a posting's rows meet what is known of the posting.
SALT = 16


class Rare:
    """The order of shingles: those not known to be frequent first, by hash; then the frequent ones, rarest first."""

    def __init__(self, hashes: np.ndarray, counts: np.ndarray) -> None:
        order = np.argsort(hashes)
        self.hashes, self.counts = hashes[order], counts[order]
        self.maybe = np.zeros(1 << 22, dtype=bool)
        self.maybe[(self.hashes >> U64(42)).astype(np.int64)] = True

    def frequent(self, h: np.ndarray) -> np.ndarray:
        """Count of each shingle that is known to be frequent, else 0."""
        out = np.zeros(len(h), dtype=np.int64)
        if len(self.hashes):
            some = np.flatnonzero(self.maybe[(h >> U64(42)).astype(np.int64)])
            at = np.searchsorted(self.hashes, h[some])
            at[at == len(self.hashes)] = 0
            hit = self.hashes[at] == h[some]
            out[some[hit]] = self.counts[at[hit]]
        return out


class Keys:
    """Keys of sets: the first number of a set's digest, or the second for classes of different sets with one first number."""

    def __init__(self, bits: int = 64, clashing: np.ndarray | None = None) -> None:
        self.bits, self.clashing = bits, np.zeros(0, dtype=U64) if clashing is None else clashing

    def __call__(self, hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
        key, second = set_keys(hashes, counts, self.bits)
        return np.where(np.isin(key, self.clashing), second, key) if len(self.clashing) else key


def _profile(batches: Iterator[pa.RecordBatch], size: int, bits: int) -> Iterator[pa.RecordBatch]:
    """Per document its set's size and key; at the end the shingles that are frequent in this task."""
    seen: set[int] = set()
    all_hashes: list[np.ndarray] = []
    docs = 0

    def batch(kind, doc, text_a, text_b, n, key, second=None, sketches=None) -> pa.RecordBatch:
        found = pa.array(sketches, pa.binary()) if sketches else pa.nulls(len(n), pa.binary())
        other = pa.nulls(len(n), pa.int64()) if second is None else pa.array(second.view(np.int64))
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(n), kind, np.int32)), doc, text_a, text_b, pa.array(n, pa.int64()), pa.array(key.view(np.int64)), other, found], names=[x.split()[0] for x in PROFILE.split(", ")])

    def frequent() -> Iterator[pa.RecordBatch]:
        if all_hashes:
            h = np.concatenate(all_hashes)
            h.sort()
            start = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
            count = np.diff(np.append(start, len(h)))
            often = count >= max(4, docs // 1000)
            if often.any():
                none = pa.nulls(int(often.sum()), pa.int64())
                yield batch(1, none, none, none, count[often], h[start[often]])

    held = 0
    for b in batches:
        for lo, hi, raw, offsets in text_slices(b, "__sf_text"):
            h, counts = shingle_sets(raw, offsets, size)
            keys, second = set_keys(h, counts, bits)
            begin = np.concatenate([[0], np.cumsum(counts)])
            sketches = [parity_sketch(h[begin[i] : begin[i + 1]]) for i in range(len(counts))]
            yield batch(0, *(b.column(c).slice(lo, hi - lo) for c in range(3)), counts, keys, second, sketches)
            fresh = np.zeros(len(keys), dtype=bool)
            for i, k in enumerate(keys.tolist()):
                if k and k not in seen:
                    seen.add(k)
                    fresh[i] = True
            all_hashes.append(h[np.repeat(fresh, counts)])
            held += len(all_hashes[-1])
            docs += int(fresh.sum())
            if held > 1_000_000:
                yield from frequent()
                all_hashes, held, docs, seen = [], 0, 0, set()
    yield from frequent()


PROFILE = "kind int, doc_id long, text_a long, text_b long, n long, key long, second long, sketch binary"


def _prefixes(rare, key_of: Keys, size: int, t_num: int, t_den: int, blocks: int, count_only: bool = False):
    """Entries of the incidence matrix that can show a link, as one binary table per block and task; to count, columns alone."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order: Rare = rare.value
        seen: set[int] = set()
        parts: list[tuple] = []
        held = 0

        def flush() -> pa.RecordBatch:
            h, k, n = (np.concatenate(x) for x in zip(*parts, strict=True))
            block = ((h >> U64(32)) % U64(blocks)).astype(np.int64)
            by = np.argsort(block, kind="stable")
            h, k, n, block = h[by], k[by], n[by], block[by]
            start = np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]]))
            stop = np.append(start[1:], len(h))
            if count_only:
                data = [h[a:z].tobytes() for a, z in zip(start, stop, strict=True)]
                return pa.RecordBatch.from_arrays([pa.array(block[start], pa.int32()), pa.array(data, pa.binary())], names=["block", "entries"])
            data = [h[a:z].tobytes() + k[a:z].tobytes() + n[a:z].astype("<u4").tobytes() for a, z in zip(start, stop, strict=True)]
            return pa.RecordBatch.from_arrays([pa.array(block[start], pa.int32()), pa.array(data, pa.binary())], names=["block", "entries"])

        for b in batches:
            for _, _, raw, offsets in text_slices(b, "__sf_text"):
                h, counts = shingle_sets(raw, offsets, size)
                keys = key_of(h, counts)
                often = order.frequent(h)
                begin = np.concatenate([[0], np.cumsum(counts)])
                any_often = np.add.reduceat(np.append(often > 0, False).astype(np.int64), begin[:-1]) > 0 if len(often) else np.zeros(len(keys), bool)
                for i, k in enumerate(keys.tolist()):
                    n = int(counts[i])
                    if not n or k in seen:
                        continue
                    seen.add(k)
                    own = h[begin[i] : begin[i + 1]]
                    most = n - -(-n * t_num // t_den) + 1
                    if any_often[i]:
                        c = often[begin[i] : begin[i + 1]]
                        own = own[np.lexsort((own, c))]
                    first = own[:most].copy()  # a view would hold the whole sets
                    parts.append((first, np.full(len(first), k, dtype=U64), np.full(len(first), n, dtype=np.int64)))
                    held += len(first)
                if held > 400_000:
                    yield flush()
                    parts, held = [], 0
                if len(seen) > 1_000_000:
                    seen = set()
        if parts:
            yield flush()

    return emit


def _entries(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n = len(blob) // 20
    return np.frombuffer(blob, U64, n), np.frombuffer(blob, U64, n, 8 * n), np.frombuffer(blob, "<u4", n, 16 * n).astype(np.int64)


def _widths(wide: int):
    """A block's columns of more than ``wide`` rows, and how many those are. A class counts once in each task that has it."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = [np.frombuffer(x, dtype=U64) for b in batches for x in b.column(1).to_pylist()]
        if not found:
            return
        h = np.concatenate(found)
        del found
        h.sort()
        start = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        size = np.diff(np.append(start, len(h)))
        many = size > wide
        yield pa.RecordBatch.from_arrays([pa.array(h[start[many]].view(np.int64)), pa.array(size[many], pa.int64())], names=["key", "n"])

    return count


PRODUCT = "kind int, a long, b long, n long, m long, shared long"


def _pairs_within(start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places (i, j), i before j, of all pairs within each of the given columns; for columns of bounded size."""
    left, right = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
    for n in np.unique(size).tolist():
        i, j = np.triu_indices(n, 1)
        at = start[size == n][:, None]
        left.append((at + i).reshape(-1))
        right.append((at + j).reshape(-1))
    return np.concatenate(left), np.concatenate(right)


def _product(t_num: int, t_den: int, wide: int):
    """A block's part of the product.

    Kind 0: pairs (a, b) of sizes n and m, in how many of the block's columns of at most ``wide`` rows they meet. Kind 1: the rows of
    wider columns, as postings (a: posting, b: row, shared: how many equal columns it stands for). Kind 2: pairs of a wide column's
    leader with its other rows.
    """

    def multiply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = [_entries(x) for b in batches for x in b.column(1).to_pylist()]
        if not found:
            return
        h, k, n = (np.concatenate(x) for x in zip(*found, strict=True))
        del found
        by = np.lexsort((k, h))
        h, k, n = h[by], k[by], n[by]
        new = np.ones(len(h), dtype=bool)
        new[1:] = (h[1:] != h[:-1]) | (k[1:] != k[:-1])
        h, k, n = h[new], k[new], n[new]
        start = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        size = np.diff(np.append(start, len(h)))
        near = lambda x, y: (n[x] * t_den >= n[y] * t_num) & (n[y] * t_den >= n[x] * t_num)
        narrow = (size > 1) & (size <= wide)
        x, y = _pairs_within(start[narrow], size[narrow])
        ok = near(x, y)
        x, y = x[ok], y[ok]
        if len(x):
            # Rows of a column ascend by key, so the pair's first has the lesser key.
            row, place = np.unique(k, return_inverse=True)
            code, first, times = np.unique(place[x] * len(row) + place[y], return_index=True, return_counts=True)
            x, y = x[first], y[first]
            yield _rows(0, k[x], k[y], n[x], n[y], times)
        many = np.flatnonzero(size > wide)
        if not len(many):
            return
        column = np.repeat(np.arange(len(start)), size)
        order = mix(h[start]) % U64(ORDERS)
        member = np.flatnonzero((size > wide)[column])
        drawn = mix(k[member] ^ (order[column[member]] * U64(0x632BE59BD9B4E019)))
        begin = np.concatenate([[0], np.cumsum(size[many])])[:-1]
        least = np.repeat(np.minimum.reduceat(drawn, begin), size[many])
        own = np.flatnonzero(drawn == least)
        which = np.repeat(np.arange(len(many)), size[many])
        lead = np.zeros(len(many), dtype=np.int64)
        lead[which[own[::-1]]] = member[own[::-1]]
        lead = lead[which]
        ok = (lead != member) & near(lead, member)
        a, b = k[lead[ok]], k[member[ok]]
        pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1), axis=0)
        zero = np.zeros(len(pairs), dtype=np.int64)
        yield _rows(2, pairs[:, 0], pairs[:, 1], zero, zero, zero)
        # Columns with the very same rows are one posting.
        sums = np.add.reduceat(mix(k[member]), begin)
        mark = mix(sums + size[many].astype(U64) * U64(0x9E3779B97F4A7C15))
        _, once, stands = np.unique(mark, return_index=True, return_counts=True)
        for_columns = np.zeros(len(many), dtype=np.int64)
        for_columns[once] = stands
        at = np.flatnonzero(for_columns[which] > 0)
        zero = np.zeros(len(at), dtype=np.int64)
        yield _rows(1, mark[which[at]], k[member[at]], zero, zero, for_columns[which[at]])

    def _rows(kind: int, a: np.ndarray, b: np.ndarray, n: np.ndarray, m: np.ndarray, shared: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array(np.full(len(a), kind, np.int32)), pa.array(a.view(np.int64)), pa.array(b.view(np.int64)), pa.array(n, pa.int64()), pa.array(m, pa.int64()), pa.array(shared, pa.int64())],
            names=[x.split()[0] for x in PRODUCT.split(", ")],
        )

    return multiply


def _bitmap(keys: DataFrame, bits: int) -> np.ndarray:
    """A bitmap of fixed size with the low bits of all keys set."""
    chunk = 1 << 15

    def gather(pdf: pd.DataFrame) -> pd.DataFrame:
        out = np.zeros(chunk, dtype=bool)
        out[pdf["low"].to_numpy()] = True
        return pd.DataFrame({"chunk": [pdf["chunk"].iloc[0]], "data": [np.packbits(out).tobytes()]})

    low = F.col("key").bitwiseAND(F.lit((1 << bits) - 1))
    at = keys.select(low.alias("low")).distinct().select(F.shiftright("low", 15).alias("chunk"), F.col("low").bitwiseAND(F.lit(chunk - 1)).alias("low"))
    out = np.zeros((1 << bits) // 8, dtype=np.uint8)
    found = at.groupBy("chunk").applyInPandas(gather, "chunk long, data binary").toArrow()
    for c, data in zip(found["chunk"].to_pylist(), found["data"], strict=True):
        out[c * chunk // 8 : (c + 1) * chunk // 8] = np.frombuffer(data.as_py(), dtype=np.uint8)
    return out


def _sets(bitmap, key_of: Keys, size: int, bits: int):
    """The sets whose keys may be asked for, each once per task."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flags = bitmap.value
        seen: set[int] = set()
        for b in batches:
            for _, _, raw, offsets in text_slices(b, "__sf_text"):
                h, counts = shingle_sets(raw, offsets, size)
                keys = key_of(h, counts)
                begin = np.concatenate([[0], np.cumsum(counts)])
                low = (keys & U64((1 << bits) - 1)).astype(np.int64)
                want = np.flatnonzero(((flags[low >> 3] >> (7 - (low & 7)).astype(np.uint8)) & 1 == 1) & (keys != 0))
                out = []
                for i in want.tolist():
                    k = int(keys[i])
                    if k not in seen:
                        seen.add(k)
                        out.append((i, h[begin[i] : begin[i + 1]].tobytes()))
                if out:
                    at = np.array([x[0] for x in out])
                    yield pa.RecordBatch.from_arrays([pa.array(keys[at].view(np.int64)), pa.array([x[1] for x in out], pa.binary())], names=["key", "shingles"])
                if len(seen) > 1_000_000:
                    seen = set()

    return emit


def parity_sketch(h: np.ndarray) -> bytes:
    """A bit per slot, the parity of the hashes that fall there; at least two slots per hash."""
    if not len(h):
        return b""
    slots = max(64, 1 << (2 * len(h) - 1).bit_length())
    return np.packbits((np.bincount(((h >> U64(7)) & U64(slots - 1)).astype(np.int64), minlength=slots) & 1).astype(bool), bitorder="little").tobytes()


def least_difference(a: bytes, b: bytes) -> int:
    """A lower bound of the symmetric difference of two sets: slots of unequal parity. The longer sketch is folded."""
    x, y = np.frombuffer(a, dtype=np.uint8), np.frombuffer(b, dtype=np.uint8)
    if len(x) < len(y):
        x, y = y, x
    if len(x) > len(y):
        x = np.bitwise_xor.reduce(x.reshape(-1, len(y)), axis=0)
    return int(np.bitwise_count(x ^ y).sum())


def least_overlap(n: int, m: int, t_num: int, t_den: int) -> int:
    """What two sets of n and m must share to be linked."""
    return -(-t_num * (n + m) // (t_num + t_den))


def _sieve(t_num: int, t_den: int):
    """Pairs whose sizes and parity sketches allow a link."""

    def sieve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, n, m = (batch.column(i).to_pylist() for i in range(4))
            x, y = batch.column(4), batch.column(5)
            ok = [i for i in range(batch.num_rows) if least_difference(x[i].as_py(), y[i].as_py()) <= n[i] + m[i] - 2 * least_overlap(n[i], m[i], t_num, t_den)]
            yield batch.select(["a", "b"]).take(pa.array(ok, pa.int64()))

    return sieve


def _meet(t_num: int, t_den: int):
    """Streams rows of postings (sorted by posting and chunk pair); gives the pairs between labels that sizes and sketches allow."""

    def compare(rows: list[tuple]) -> set[tuple[int, int]]:
        if len(rows) < 2 or rows[0][5] == rows[-1][5]:
            return set()
        i, j = rows[0][1], rows[0][2]
        own, key, label, n = (np.array([r[c] for r in rows], dtype=np.int64) for c in (3, 4, 5, 6))
        # Sketches of one length each; the longer ones are folded for the shorter, level by level.
        lengths = np.array([len(r[7]) for r in rows])
        out: set[tuple[int, int]] = set()
        folded: dict[int, np.ndarray] = {}
        for size in np.unique(lengths).tolist():
            at = np.flatnonzero(lengths >= size)
            folded[size] = np.zeros((len(rows), size), dtype=np.uint8)
            for k in at.tolist():
                folded[size][k] = np.bitwise_xor.reduce(np.frombuffer(rows[k][7], dtype=np.uint8).reshape(-1, size), axis=0)
        for x in range(len(rows) - 1):
            y = np.arange(x + 1, len(rows))
            ok = (label[y] != label[x]) & (n[y] * t_den >= n[x] * t_num) & (n[x] * t_den >= n[y] * t_num)
            if i != j:
                ok &= own[y] != own[x]
            y = y[ok]
            if not len(y):
                continue
            allowed = n[y] + n[x] - 2 * -(-t_num * (n[y] + n[x]) // (t_num + t_den))
            for size in np.unique(np.minimum(lengths[y], lengths[x])).tolist():
                z = np.minimum(lengths[y], lengths[x]) == size
                m = folded[size]
                apart = np.bitwise_count(m[y[z]] ^ m[x]).sum(axis=1)
                for b in key[y[z][apart <= allowed[z]]].tolist():
                    a = int(key[x])
                    # Keys are ordered as the product orders them: without sign.
                    out.add((a, b) if a & _MASK < b & _MASK else (b, a))
        return out

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        out: set[tuple[int, int]] = set()
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and held[-1][:3] != row[:3]:
                    out |= compare(held)
                    held = []
                    if len(out) > 100_000:
                        yield _pair_batch(out)
                        out = set()
                held.append(row)
        out |= compare(held)
        yield _pair_batch(out)

    return meet


_MASK = (1 << 64) - 1


def _pair_batch(pairs: set[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([p[0] for p in pairs], pa.int64()), pa.array([p[1] for p in pairs], pa.int64())], names=["a", "b"])


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted sets."""
    at = np.searchsorted(a, b)
    at[at == len(a)] = 0
    return int((a[at] == b).sum()) if len(a) else 0


def linked(a: np.ndarray, b: np.ndarray, t_num: int, t_den: int) -> bool:
    """Whether two sets reach the similarity; sizes alone rule most out."""
    small, large = min(len(a), len(b)), max(len(a), len(b))
    if small * t_den < large * t_num:
        return False
    both = overlap(a, b)
    return both * t_den >= (len(a) + len(b) - both) * t_num


def _verifier(t_num: int, t_den: int):
    """Streams rows (a, part, b, shingles) in which a's own set comes first."""

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own_key, own = None, None
        for batch in batches:
            out = []
            a, b, data = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
            for i in range(batch.num_rows):
                s = np.frombuffer(data[i].as_py(), dtype=U64)
                if b[i] is None:
                    own_key, own = a[i], s
                elif own_key == a[i] and linked(own, s, t_num, t_den):
                    out.append((a[i], b[i]))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64())], names=["a", "b"])

    return verify


def _least_shared(n: Column, m: Column, t_num: int, t_den: int) -> Column:
    """In how many columns of the kept entries two linked sets of n and m meet at least; never less than one."""
    up = lambda x, d: F.ceil(x / F.lit(d)).cast("long") if d != 1 else x
    both = up(F.lit(t_num) * (n + m), t_num + t_den)
    return both - (up(F.lit(t_num) * F.greatest(n, m), t_den) - 1)


class JaccardJoin:
    """The join over one table; results are per document.

    Null or empty texts, and those of blanks alone, have no shingles and link with nothing. Repeated rows and texts with
    equal sets are of one class. Rows of a null id take part; a component's id is its least non-null one. Other columns of
    the table play no part; an empty table gives no rows.
    """

    def __init__(self, docs: DataFrame, text: str = "text", doc_id: str = "doc_id", size: int = 5, threshold: tuple[int, int] = (75, 100), max_frequent: int = 1 << 20, bitmap_bits: int = 27, entries_per_block: int = 1_000_000, wide: int = 16, rounds: int = 2, chunk: int = 4096, key_bits: int = 64) -> None:
        self.spark: SparkSession = docs.sparkSession
        whole = F.col(text).cast("string")
        self.rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), *text_marks(whole), whole.alias("__sf_text"))
        self.size, (self.t_num, self.t_den) = size, threshold
        self.max_frequent, self.bits, self.per_block, self.wide, self.rounds, self.chunk = max_frequent, bitmap_bits, entries_per_block, wide, rounds, chunk
        self.key_of = Keys(key_bits)

    def _scan(self, function, schema: str) -> DataFrame:
        return self.rows.mapInArrow(tidy(function), schema)

    def _possible(self, pairs: DataFrame, classes: DataFrame) -> DataFrame:
        """The pairs that sketches allow: bounds on sizes and parities, which no link fails."""
        x, y = (classes.select(F.col("key").alias(k), F.col("n").alias(f"n{k}"), F.col("sketch").alias(f"s{k}")) for k in "ab")
        met = pairs.join(x, "a").join(y, "b").select("a", "b", "na", "nb", "sa", "sb")
        return materialise(met.mapInArrow(tidy(_sieve(self.t_num, self.t_den)), "a long, b long"), "possible")

    def _verify(self, pairs: DataFrame) -> DataFrame:
        """The pairs (a, b), distinct, that are links."""
        keys = pairs.select(F.col("a").alias("key")).unionByName(pairs.select(F.col("b").alias("key"))).distinct()
        bitmap = self.spark.sparkContext.broadcast(_bitmap(keys, self.bits))
        sets = self._scan(_sets(bitmap, self.key_of, self.size, self.bits), "key long, shingles binary")
        sets = materialise(sets.groupBy("key").agg(F.first("shingles").alias("shingles")), "sets")
        # A leader of many pairs is dealt to several parts, each with a copy of its set.
        load = pairs.groupBy("a").agg(F.count("*").alias("load")).withColumn("parts", (1 + F.floor(F.col("load") / 1000)).cast("int"))
        many = load.where("parts > 1").select("a", F.col("parts").alias("many"))
        dealt = pairs.join(many, "a", "left").withColumn("part", F.pmod(F.xxhash64("b"), F.coalesce("many", F.lit(1))).cast("int")).select("a", "b", "part")
        own = load.join(sets, load["a"] == sets["key"]).select("a", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(None).cast("long").alias("b"), "shingles")
        other = dealt.join(sets, dealt["b"] == sets["key"]).select("a", "part", "b", "shingles")
        met = own.unionByName(other).repartition("a", "part").sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())
        return met.select("a", "b", "shingles").mapInArrow(tidy(_verifier(self.t_num, self.t_den)), "a long, b long")

    def _most(self, counts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
        """The most frequent shingles, at most ``max_frequent``: all of the order that travels to tasks."""
        top = counts.orderBy(F.desc("n"), "key").limit(self.max_frequent).toArrow()
        return top["key"].to_numpy().view(U64), top["n"].to_numpy()

    def _merged(self, a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        h, n = np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
        by = np.lexsort((-n, h))
        h, n = h[by], n[by]
        first = np.ones(len(h), dtype=bool)
        first[1:] = h[1:] != h[:-1]
        h, n = h[first], n[first]
        top = np.argsort(-n, kind="stable")[: self.max_frequent]
        return h[top], n[top]

    def _unique_keys(self, profile: DataFrame) -> DataFrame:
        """The documents of the profile under keys that no two different sets have."""
        docs = profile.where("kind = 0").select("doc_id", "text_a", "text_b", F.col("n").alias("n_shingles"), "key", "second", "sketch")
        clash = lambda d: d.groupBy("key").agg(F.min("second").alias("x"), F.max("second").alias("y")).where("x <> y").select("key")
        # About n^2 / 2^65 of n classes: 70 of 5e10.
        found = clash(docs).toArrow()["key"].to_numpy()
        if not len(found):
            return docs
        self.key_of.clashing = found.astype(np.int64).view(U64)
        names = self.spark.createDataFrame([(int(k),) for k in found], "key long").withColumn("__sf_clash", F.lit(True))
        docs = docs.join(F.broadcast(names), "key", "left").withColumn("key", F.when(F.col("__sf_clash"), F.col("second")).otherwise(F.col("key"))).drop("__sf_clash")
        if clash(docs).limit(1).count():
            raise RuntimeError("digests of different sets agree in both halves")
        return docs

    def _counted(self, product: DataFrame) -> DataFrame:
        """The pairs (a, b) that the counts of all blocks allow, and those of leaders."""
        counts = product.where("kind = 0").groupBy("a", "b").agg(F.first("n").alias("n"), F.first("m").alias("m"), F.sum("shared").alias("shared"))
        led = product.where("kind = 2").select("a", "b")
        enough = _least_shared(F.col("n"), F.col("m"), self.t_num, self.t_den)
        slack = F.lit(0)
        if led.limit(1).count():
            # What two rows may share in wide columns is at most the lesser number of wide columns of the two.
            in_wide = product.where("kind = 1").groupBy(F.col("b").alias("row")).agg(F.sum("shared").alias("wide"))
            x, y = (in_wide.select(F.col("row").alias(c), F.col("wide").alias(f"w{c}")) for c in "ab")
            short = counts.where(F.col("shared") < enough).join(x, "a").join(y, "b")
            slack = F.least("wa", "wb")
            more = short.where(F.col("shared") >= enough - slack).select("a", "b")
            return counts.where(F.col("shared") >= enough).select("a", "b").unionByName(more).unionByName(led).distinct()
        return counts.where(F.col("shared") >= enough).select("a", "b")

    def components(self) -> DataFrame:
        """doc_id, n_shingles, component_id, class_key, class_size, component_key of every row, and two hashes of its text. Keys of rows without shingles: 0, null."""
        size, t, bits = self.size, (self.t_num, self.t_den), self.key_of.bits
        profile = materialise(self._scan(lambda it: _profile(it, size, bits), PROFILE), "profile")
        docs = self._unique_keys(profile)
        classes = materialise(docs.where("key <> 0").groupBy("key").agg(F.first("n_shingles").alias("n"), F.first("sketch").alias("sketch"), F.min("doc_id").alias("least"), F.count("*").alias("class_size")), "classes")
        frequent = self._most(profile.where("kind = 1").groupBy("key").agg(F.sum("n").alias("n")))
        total = docs.agg(F.sum("n_shingles")).first()[0] or 0
        blocks = max(8, int(total * (self.t_den - self.t_num) // self.t_den // self.per_block))

        def dealt(count_only: bool = False) -> DataFrame:
            rare = self.spark.sparkContext.broadcast(Rare(*frequent))
            return self._scan(_prefixes(rare, self.key_of, size, *t, blocks, count_only), "block int, entries binary").repartitionById(blocks, F.col("block"))

        for _ in range(self.rounds):
            more = self._most(dealt(True).mapInArrow(tidy(_widths(self.wide)), "key long, n long"))
            known = len(frequent[0])
            frequent = self._merged(frequent, more)
            if len(frequent[0]) == known:
                break
        product = materialise(dealt().mapInArrow(tidy(_product(*t, self.wide)), PRODUCT), "product")
        pairs = materialise(self._counted(product), "pairs")
        links = materialise(self._verify(self._possible(pairs, classes)), "links")
        labels = connected(links)
        postings = product.where("kind = 1").select(F.col("a").alias("posting"), F.col("b").alias("key")).distinct()
        extra = materialise(self._open_pairs(postings, labels, pairs, classes), "open_pairs")
        if extra.limit(1).count():
            labels = merged(labels, materialise(self._verify(extra), "more_links"))
        grouped = materialise(classes.join(labels, classes["key"] == labels["node"], "left").select(classes["key"], "least", "class_size", F.coalesce("label", classes["key"]).alias("component_key")), "grouped")
        component = grouped.groupBy("component_key").agg(F.min("least").alias("component_id"), F.count("*").alias("__sf_classes"))
        rows, all_classes = (x.count() for x in (docs, grouped))
        by_key = join_hot(grouped, component, "component_key", hot_keys(component, "component_key", "__sf_classes", all_classes), by=("key",))
        by_key = by_key.select("key", "component_key", "component_id", "class_size")
        # One class, or one component of classes, can hold a third of all rows.
        out = join_hot(docs.drop("sketch", "second"), by_key, "key", hot_keys(classes, "key", "class_size", rows), "left", by=("doc_id", "text_a"))
        return out.select("doc_id", "n_shingles", F.when(F.col("key") == 0, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), F.col("key").alias("class_key"), F.coalesce("class_size", F.lit(1)).alias("class_size"), "component_key", "text_a", "text_b")

    def _open_pairs(self, postings: DataFrame, labels: DataFrame, done: DataFrame, classes: DataFrame) -> DataFrame:
        """Pairs of one posting in different components that sizes and sketches allow, not yet verified.

        Postings with the same least component meet as one group, for near copies share many of them and each pair should
        come up once. A group's rows are cut into chunks; a task gets one chunk, or two to compare with each other, so what it
        holds is bounded however large the group is.
        """
        known = postings.join(labels, postings["key"] == labels["node"], "left").select("posting", "key", F.coalesce("label", "key").alias("label"))
        mixed = known.groupBy("posting").agg(F.min("label").alias("least"), F.max("label").alias("most")).where("least <> most").select("posting", "least")
        rest = materialise(_met(known, mixed).select(F.col("least").alias("posting"), "key", "label").distinct(), "open_groups")
        sizes = rest.groupBy("posting").agg(F.count("*").alias("rows"))
        rest = _met(rest, sizes).withColumn("chunks", (1 + F.floor((F.col("rows") - 1) / self.chunk)).cast("int"))
        own = F.pmod(F.xxhash64("key", "posting"), F.col("chunks")).cast("int")
        dealt = rest.select("posting", "key", "label", "chunks", own.alias("own")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
        dealt = dealt.select("posting", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "key", "label").join(classes.select("key", "n", "sketch"), "key")
        met = dealt.repartition("posting", "i", "j").sortWithinPartitions("posting", "i", "j", "label", "key")
        pairs = met.select("posting", "i", "j", "own", "key", "label", "n", "sketch").mapInArrow(tidy(_meet(self.t_num, self.t_den)), "a long, b long").distinct()
        return pairs.join(done, ["a", "b"], "left_anti")


def _met(rows: DataFrame, known: DataFrame) -> DataFrame:
    """Rows (posting, key, ...) with what is known of their posting; a posting's rows are dealt to ``SALT`` parts, so no hot one is in one task."""
    part = F.pmod(F.xxhash64("key"), F.lit(SALT)).cast("int")
    copies = known.withColumn("__sf_part", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    return rows.withColumn("__sf_part", part).join(copies, ["posting", "__sf_part"]).drop("__sf_part")


def text_marks(text: Column) -> list[Column]:
    """Two hashes that stand for a whole text beside its id."""
    return [F.xxhash64(text).alias("text_a"), F.xxhash64(F.lit(7), F.octet_length(text), text).alias("text_b")]


def near_duplicate_groups(docs: DataFrame, **how) -> DataFrame:
    return JaccardJoin(docs, **how).components()


#: The most dropped rows that are sent to all tasks; of more, both sides are shuffled.
MOST_SENT = 500_000


def drop_near_copies(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", most_sent: int = MOST_SENT, **how) -> DataFrame:
    """``docs`` with one row of each group of linked documents: the one with the least id.

    Documents without shingles are in no group and stay. Of rows of the least id the one with the least text hash stays, of rows that repeat
    its id and text as well one. A group of null ids alone keeps one. Empty tables stay empty; all columns are kept.
    """
    found = near_duplicate_groups(docs, text=text, doc_id=doc_id, **how).where("component_key IS NOT NULL")
    row = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_a", "text_b")
    groups = materialise(found.select("component_key", row.alias("row")), "near_groups")
    stay = groups.groupBy("component_key").agg(F.min("row").alias("first"), F.count("*").alias("rows")).where("rows > 1")
    met = join_hot(groups, stay, "component_key", hot_keys(stay, "component_key", "rows", groups.count()), by=("row",))
    told = materialise(met.select("row", (F.col("row") == F.col("first")).alias("stays")), "told")
    gone = told.where("NOT stays").select("row").distinct().select(F.col("row.doc_id").alias("__sf_id"), F.col("row.text_a").alias("__sf_a"), F.col("row.text_b").alias("__sf_b"))
    gone = materialise(gone, "gone")
    kept_twice = told.where("stays").groupBy("row").count().where("count > 1").limit(1).count()
    whole = F.col(f"`{text}`").cast("string")
    a, b = text_marks(whole)
    marked = docs.withColumn("__sf_id", F.col(f"`{doc_id}`").cast("long")).withColumn("__sf_a", a).withColumn("__sf_b", b)
    same = marked["__sf_id"].eqNullSafe(gone["__sf_id"]) & (marked["__sf_a"] == gone["__sf_a"]) & (marked["__sf_b"] == gone["__sf_b"])
    left = marked.join(F.broadcast(gone) if gone.count() <= most_sent else gone.hint("merge"), same, "left_anti")
    if kept_twice:
        # Rows without shingles are in no group: they are told apart by a number each.
        none = F.when(~F.coalesce(whole.rlike(r"[^\x20\x09-\x0D]"), F.lit(False)), F.monotonically_increasing_id())
        left = left.withColumn("__sf_n", none).dropDuplicates(["__sf_id", "__sf_a", "__sf_b", "__sf_n"])
    return left.select(*[F.col(f"`{c}`") for c in docs.columns])


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return near_duplicate_groups(docs).select("doc_id", "n_shingles", "component_id")


