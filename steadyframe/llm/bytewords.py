"""Vectorised word and shingle hashing straight on Arrow's UTF-8 buffers."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

U64 = np.uint64
#: Odd step between the keys of lanes and of shingle places.
_STEP = 0x9E3779B97F4A7C15


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


#: Bytes with A-Z as a-z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] = LOWER[97:123]
#: The first k bytes of a lane.
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], dtype=U64)
#: Word bytes: all but blank, tab, line feed, vertical tab, form feed, return.
SPACED = np.ones(256, dtype=bool)
SPACED[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = False
#: Word bytes: digits, letters and everything beyond ASCII.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[0x30:0x3A] = ALNUM[0x41:0x5B] = ALNUM[0x61:0x7B] = True
ALNUM[0x80:] = True


def text_slices(batch: pa.RecordBatch | pa.Table, column: str, most: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of rows of about ``most`` bytes.

    A longer text is a run of its own, so no text is ever cut. Nulls have no bytes.
    """
    col = batch.column(column)
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("")
    col = col.cast(pa.large_string())
    n = len(col)
    if not n:
        return
    _, off, data = col.buffers()
    offsets = np.frombuffer(off, dtype=np.int64)[col.offset : col.offset + n + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + most, side="right")) - 1
        hi = min(max(hi, lo + 1), n)
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


@dataclass
class Words:
    """Words of a run of texts: where each lies, its row, the hash of its lower-case bytes, and these bytes themselves.

    The bytes are in lanes of eight, zero-filled at the end; ``first`` is each word's first lane and, last, their number.
    """

    start: np.ndarray
    end: np.ndarray
    row: np.ndarray
    hash: np.ndarray
    lanes: np.ndarray
    first: np.ndarray

    def __len__(self) -> int:
        return len(self.start)


def words_of(raw: np.ndarray, offsets: np.ndarray, kind: np.ndarray, seed: int = 0) -> Words:
    """All words of a run of texts.

    A lane is mixed under a key of its place before lanes are added up, so equal bytes at other places, or a swap of
    parts, give unrelated hashes; there is no algebra between bytes that a repetitive word could follow.
    """
    n = len(raw)
    inside = kind[raw]
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    first = inside.copy()
    last = inside
    if n:
        first[1:] &= ~inside[:-1] | edge[1:n]
        last[:-1] &= ~inside[1:] | edge[1:n]
    start = np.flatnonzero(first)
    end = np.flatnonzero(last) + 1
    row = np.searchsorted(offsets, start, side="right") - 1
    low = np.zeros(n + 8, dtype=np.uint8)
    np.take(LOWER, raw, out=low[:n])
    eight = np.ndarray(n + 1, dtype="<u8", buffer=low, strides=(1,))
    length = end - start
    lane_end = np.cumsum((length + 7) >> 3)
    lane_first = np.concatenate([[0], lane_end]).astype(np.int64)
    lanes = np.empty(lane_first[-1], dtype=U64)
    lanes[lane_first[:-1]] = eight[start] & _FIRST[np.minimum(length, 8)]
    long = np.flatnonzero(length > 8)
    if len(long):
        more = (length[long] - 1) >> 3
        place = np.arange(int(more.sum())) - np.repeat(np.cumsum(more) - more, more) + 1
        at = np.repeat(start[long], more) + 8 * place
        lanes[np.repeat(lane_first[long], more) + place] = eight[at] & _FIRST[np.minimum(np.repeat(end[long], more) - at, 8)]
    return Words(start, end, row, _hash(length, lanes, lane_first, seed), lanes, lane_first)


def _hash(length: np.ndarray, lanes: np.ndarray, first: np.ndarray, seed: int) -> np.ndarray:
    """Hashes of words from their lanes."""
    n = np.diff(first)
    with np.errstate(over="ignore"):
        key = mix(np.arange(1, int(n.max(initial=1)) + 1, dtype=U64) * U64(_STEP) + U64(seed))
        h = mix(lanes[first[:-1]] ^ key[0]) + length.astype(U64) * U64(0xD1342543DE82EF95)
        long = np.flatnonzero(n > 1)
        if len(long):
            more = n[long] - 1
            head = np.cumsum(more) - more
            place = np.arange(int(more.sum())) - np.repeat(head, more) + 1
            h[long] += np.add.reduceat(mix(lanes[np.repeat(first[long], more) + place] ^ key[place]), head)
        return mix(h)


def rehashed(words: Words, seed: int) -> np.ndarray:
    """The words' hashes under another seed."""
    return _hash(words.end - words.start, words.lanes, words.first, seed)


def same_words(a: Words, at: np.ndarray, b: Words, of: np.ndarray) -> np.ndarray:
    """Whether a's words ``at`` have the very lower-case bytes of b's words ``of``, one by one."""
    same = (a.end - a.start)[at] == (b.end - b.start)[of]
    same &= a.lanes[a.first[at]] == b.lanes[b.first[of]]
    n = (a.first[at + 1] - a.first[at]) * same
    long = np.flatnonzero(n > 1)
    if len(long):
        more = n[long] - 1
        head = np.cumsum(more) - more
        place = np.arange(int(more.sum())) - np.repeat(head, more) + 1
        like = a.lanes[np.repeat(a.first[at[long]], more) + place] == b.lanes[np.repeat(b.first[of[long]], more) + place]
        same[long] = np.logical_and.reduceat(like, head)
    return same


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, sorted, end to end, and their counts by row.

    A text of fewer words than ``size`` has its whole sequence as its one shingle;
    a text without words has none.
    """
    rows = len(offsets) - 1
    found = words_of(raw, offsets, SPACED)
    row, h = found.row, found.hash
    n_words = np.bincount(row, minlength=rows).astype(np.int64)
    if not len(h):
        return np.zeros(0, dtype=U64), n_words
    with np.errstate(over="ignore"):
        total = len(h) - size + 1
        if total > 0:
            out = np.zeros(total, dtype=U64)
            for k in range(size):
                out += mix(h[k : k + total] + U64(k + 1) * U64(_STEP)) if k else h[:total] * U64(0xA24BAED4963EE407)
            same = row[:total] == row[size - 1 :]
            out, of = mix(out[same]), row[:total][same]
        else:
            out, of = np.zeros(0, dtype=U64), np.zeros(0, dtype=np.int64)
    short = np.flatnonzero((n_words > 0) & (n_words < size))
    if len(short):
        begin = np.concatenate([[0], np.cumsum(n_words)])
        extra = np.array([_sequence(h[begin[r] : begin[r + 1]]) for r in short], dtype=U64)
        out, of = np.concatenate([out, extra]), np.concatenate([of, short])
        order = np.argsort(of, kind="stable")
        out, of = out[order], of[order]
    bound = np.searchsorted(of, np.arange(rows + 1))
    for r in range(rows):
        out[bound[r] : bound[r + 1]].sort()
    keep = np.ones(len(out), dtype=bool)
    keep[1:] = (out[1:] != out[:-1]) | (of[1:] != of[:-1])
    out, of = out[keep], of[keep]
    return out, np.bincount(of, minlength=rows).astype(np.int64)


def _sequence(h: np.ndarray) -> int:
    """Hash of a whole short sequence, apart from those of full shingles."""
    x = 0xC2B2AE3D27D4EB4F ^ len(h)
    for v in h.tolist():
        x = int(mix(np.array([(x * _STEP + v) & ((1 << 64) - 1)], dtype=U64))[0])
    return x


def set_keys(hashes: np.ndarray, counts: np.ndarray, bits: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit numbers of each row's set, from one keyed digest of its sorted shingles; equal sets have equal ones.

    The first is cut to ``bits``. Neither is 0 but for an empty set.
    """
    out = np.zeros((len(counts), 2), dtype=U64)
    data = memoryview(np.ascontiguousarray(hashes)).cast("B")
    at = 0
    for i, n in enumerate(counts.tolist()):
        if n:
            out[i] = np.frombuffer(hashlib.blake2b(data[8 * at : 8 * (at + n)], digest_size=16).digest(), dtype="<u8")
            at += n
    key = out[:, 0] & U64((1 << bits) - 1)
    second = out[:, 1].copy()
    for x in (key, second):
        x[(x == 0) & (counts > 0)] = 1
    return key, second
