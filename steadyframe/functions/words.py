"""Rows of fixed width as 64-bit words, and sorting networks over them.

A row's fields are laid end to end as bits, most significant first, so that rows compare as their key words do in order, and what a comparator
exchanges is as few words as the schema allows. How many there are, and which slots a network touches, follows from schema and length.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

#: Slots that a pass of the network works on at a time: what a core's cache holds.
TILE = 1 << 14
#: Slots side by side in a tile that reaches across others, at least.
NEAR = 16


def width(kind: pa.DataType) -> int:
    """Bits of a value."""
    return 1 if pa.types.is_boolean(kind) else kind.bit_width


def check_fixed(name: str, kind: pa.DataType) -> None:
    if not (pa.types.is_integer(kind) or pa.types.is_floating(kind) or pa.types.is_boolean(kind)):
        raise TypeError(f"at G2 all columns must be of fixed width; {name} is {kind}")


def _flat(col: pa.ChunkedArray | pa.Array) -> pa.Array:
    return col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col


def valid_bits(col: pa.ChunkedArray) -> np.ndarray:
    return _flat(col).is_valid().to_numpy(zero_copy_only=False).astype(np.uint64)


def raw_bits(col: pa.ChunkedArray) -> np.ndarray:
    """The bits of each value, 0 for a null."""
    kind, col = col.type, _flat(col)
    v = col.fill_null(False if pa.types.is_boolean(kind) else 0).to_numpy(zero_copy_only=False)
    return v.astype(np.uint64) if v.dtype == bool else np.ascontiguousarray(v).view(f"u{v.dtype.itemsize}").astype(np.uint64)


def from_raw(bits: np.ndarray, valid: np.ndarray, kind: pa.DataType) -> pa.Array:
    if pa.types.is_boolean(kind):
        v = bits.astype(bool)
    else:
        v = bits.astype(f"u{width(kind) // 8}").view(kind.to_pandas_dtype())
    return pa.array(v, kind, mask=valid == 0)


def flip_sign(bits: np.ndarray, kind: pa.DataType) -> np.ndarray:
    """From a signed number's bits to such as compare as unsigned ones, and back."""
    return bits ^ np.uint64(1 << (width(kind) - 1)) if pa.types.is_signed_integer(kind) else bits


def pack(fields: list[tuple[np.ndarray, int]], n: int) -> np.ndarray:
    """Fields of (bits, how many) end to end, as (words, n)."""
    out = np.zeros((max(1, -(-sum(w for _, w in fields) // 64)), n), dtype=np.uint64)
    at = 0
    for bits, w in fields:
        word, free = at // 64, 64 - at % 64
        if w <= free:
            out[word] |= bits << np.uint64(free - w)
        else:
            out[word] |= bits >> np.uint64(w - free)
            out[word + 1] |= bits << np.uint64(64 - (w - free))
        at += w
    return out


def unpack(words: list[np.ndarray] | np.ndarray, widths: list[int]) -> list[np.ndarray]:
    out, at = [], 0
    for w in widths:
        word, free = at // 64, 64 - at % 64
        low = np.uint64((1 << w) - 1)
        if w <= free:
            out.append(words[word] >> np.uint64(free - w) & low)
        else:
            out.append((words[word] << np.uint64(w - free) | words[word + 1] >> np.uint64(64 - (w - free))) & low)
        at += w
    return out


def pack_columns(table: pa.Table, names: list[str]) -> np.ndarray:
    """The named columns, of fixed width, with a bit each for whether there is a value."""
    fields = []
    for c in names:
        check_fixed(c, table.schema.field(c).type)
        fields += [(valid_bits(table.column(c)), 1), (raw_bits(table.column(c)), width(table.schema.field(c).type))]
    return pack(fields, table.num_rows)


def unpack_columns(table: pa.Table, names: list[str], words: list[np.ndarray] | np.ndarray) -> pa.Table:
    """The table with the named columns as the words have them."""
    kinds = [table.schema.field(c).type for c in names]
    found = unpack(words, [w for kind in kinds for w in (1, width(kind))])
    for k, (c, kind) in enumerate(zip(names, kinds, strict=True)):
        table = table.set_column(table.schema.get_field_index(c), table.schema.field(c), from_raw(found[2 * k + 1], found[2 * k], kind))
    return table


def _levels(tile: np.ndarray, keys: int, levels: list[tuple[int, np.ndarray | bool]], spare: np.ndarray) -> None:
    """Comparators between rows of a tile (rows, words, slots side by side), in place: (distance in rows, where the greater one comes first)."""
    rows, k, near = tile.shape
    for gap, down in levels:
        pairs = tile.reshape(rows // (2 * gap), 2, gap * k * near)
        x, y = pairs[:, 0], pairs[:, 1]
        moved = np.bitwise_xor(x, y, out=spare[: x.size].reshape(x.shape))
        words = (rows // 2, k, near)
        same, greater = (moved == 0).reshape(words), (x > y).reshape(words)
        more = greater[:, keys - 1]
        for w in range(keys - 2, -1, -1):
            more = greater[:, w] | (same[:, w] & more)
        more = more ^ down
        change = np.negative(more.view(np.int8)).astype(np.int64).view(np.uint64)
        by_word = moved.reshape(words)
        by_word &= change[:, None]
        x ^= moved
        y ^= moved


def sort_words(words: np.ndarray, keys: int, run: int = 1) -> np.ndarray:
    """Rows (words, n) in order of their first ``keys`` words by the bitonic network of n slots, a power of two, in place.

    ``run``: rows lie in ascending runs of this length (a power of two), which the network then only merges. Levels that link slots farther apart than a tile
    are taken together, for some neighbouring slots of every tile at a time; the others tile by tile, near ones on the transposed tile.
    """
    k, n = words.shape
    if n <= run:
        return words
    if run > 1:
        # Every second run backwards, as the network's stages leave them.
        odd = words.reshape(k, n // run, run)[:, 1::2]
        odd[:] = odd[:, :, ::-1].copy()
    tile = min(TILE, n)
    near = 1 << (tile.bit_length() - 1) // 2
    rows = tile // near
    place = np.arange(tile).reshape(rows, near)
    downs: dict = {}

    def down(stage: int, gap: int, turned: bool) -> np.ndarray:
        if (stage, gap, turned) not in downs:
            at = np.ascontiguousarray(place.T if turned else place)
            at = at.reshape(-1, 2, gap if turned else gap // near, at.shape[1])[:, 0].reshape(-1, at.shape[1])
            downs[stage, gap, turned] = (at & stage) != 0
        return downs[stage, gap, turned]

    far = max(1, n // tile)
    spare = np.empty(k * max(tile, far * NEAR) // 2, dtype=np.uint64)
    flat, turned = np.empty((rows, k, near), dtype=np.uint64), np.empty((near, k, rows), dtype=np.uint64)

    def within(lo: int, stages: list[int]) -> None:
        """Levels of the stages within the tile at ``lo``."""
        home = words[:, lo : lo + tile].reshape(k, rows, near).transpose(1, 0, 2)
        here = home
        for stage in stages:
            whole = bool(lo & stage) if stage >= tile else None
            gaps = [g for g in (stage >> j for j in range(1, stage.bit_length())) if g < tile]
            wide, close = [g for g in gaps if g >= near], [g for g in gaps if g < near]
            if wide:
                if here is not flat:
                    flat[:] = here if here is home else here.transpose(2, 1, 0)
                    here = flat
                _levels(flat, keys, [(g // near, down(stage, g, False) if whole is None else whole) for g in wide], spare)
            if close:
                if here is not turned:
                    turned[:] = here.transpose(2, 1, 0)
                    here = turned
                _levels(turned, keys, [(g, down(stage, g, True) if whole is None else whole) for g in close], spare)
        home[:] = here if here is flat else here.transpose(2, 1, 0)

    first = [s for s in (1 << j for j in range(1, tile.bit_length())) if s > run]
    if first:
        for lo in range(0, n, tile):
            within(lo, first)
    stage = max(2 * tile, 2 * run)
    while stage <= n:
        high = stage // tile
        side = min(tile, max(tile // high, NEAR))
        across = np.empty((high, k, side), dtype=np.uint64)
        spans = words.reshape(k, n // stage, high, tile).transpose(1, 2, 0, 3)
        gaps = [high >> j for j in range(1, high.bit_length())]
        for span in range(n // stage):
            for at in range(0, tile, side):
                across[:] = spans[span, :, :, at : at + side]
                _levels(across, keys, [(g, bool(span & 1)) for g in gaps], spare)
                spans[span, :, :, at : at + side] = across
        for lo in range(0, n, tile):
            within(lo, [stage])
        stage *= 2
    return words
