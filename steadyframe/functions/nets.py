"""Data-oblivious networks on NumPy arrays.

Which slots a level touches follows from the length alone; only masks differ. Lengths are powers of two.
"""

from __future__ import annotations

import hashlib

import numpy as np


def pow2(n: int) -> int:
    """Least power of two that is at least n (and 1)."""
    return 1 << max(0, int(n) - 1).bit_length()


def cmp3(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """1, 0 or -1 as a is more than, equal to or less than b."""
    return (a > b).astype(np.int8) - (a < b).astype(np.int8)


def select_by_mask(c: np.ndarray, yes: np.ndarray, no: np.ndarray) -> np.ndarray:
    """yes where c holds, else no; both are read."""
    return np.where(c, yes, no)


def swap_if(x: np.ndarray, y: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """x and y, exchanged where c holds; both are always written."""
    return np.where(c, y, x), np.where(c, x, y)


def swap_if_branching(x: np.ndarray, y: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As swap_if, but touching only what changes: for the baseline that a trace check must catch."""
    x, y = x.copy(), y.copy()
    at = np.flatnonzero(c)
    x[at], y[at] = y[at], x[at].copy()
    return x, y


def write_if(dst: np.ndarray, src: np.ndarray, c: np.ndarray) -> np.ndarray:
    """dst, overwritten by src where c holds."""
    return np.where(c, src, dst)


def count_marks(mark: np.ndarray, lo: int = 0, hi: int | None = None) -> int:
    return int(np.asarray(mark, dtype=np.int64)[lo:hi].sum())


def _halves(cols: list[np.ndarray], c: np.ndarray, spans: int, half: int) -> list[np.ndarray]:
    out = []
    for v in cols:
        w = v.reshape(spans, 2, half)
        a, b = swap_if(w[:, 0], w[:, 1], c)
        out.append(np.stack([a, b], axis=1).reshape(-1))
    return out


def rotation_bits(z: np.ndarray, m: np.ndarray, half: int, i: np.ndarray) -> np.ndarray:
    """Which slots i of the left halves change sides: z is where a span's run begins, m how many rows are of the left half."""
    cut = (z + m) % half
    wrap = ((z % half) + m >= half) ^ (z >= half)
    return wrap[:, None] ^ (i[None, :] >= cut[:, None])


def _level(cols: list[np.ndarray], before: np.ndarray, half: int, z0: int) -> list[np.ndarray]:
    n = len(cols[0])
    start = np.arange(0, n, 2 * half)
    z = (z0 + before[start]) % (2 * half)
    m = before[start + half] - before[start]
    return _halves(cols, rotation_bits(z, m, half, np.arange(half)), len(start), half)


def compact_levels(cols: list[np.ndarray], mark: np.ndarray, z0: int = 0, top: int | None = None) -> list[np.ndarray]:
    """Inner levels of a compaction: marked rows gather in order from slot z0 (cyclic), for spans up to ``top`` slots."""
    n = len(mark)
    before = np.concatenate([[0], np.cumsum(np.asarray(mark, dtype=np.int64))])
    half = 1
    while 2 * half <= (top or n):
        cols = _level(cols, before, half, z0)
        half *= 2
    return cols


def spread_levels(cols: list[np.ndarray], taken: np.ndarray, z0: int = 0, top: int | None = None) -> list[np.ndarray]:
    """Inverse of compact_levels: rows that lie together from z0 go to the slots where ``taken`` holds, in order."""
    n = len(taken)
    before = np.concatenate([[0], np.cumsum(np.asarray(taken, dtype=np.int64))])
    half = (top or n) // 2
    while half >= 1:
        cols = _level(cols, before, half, z0)
        half //= 2
    return cols


def stripe_level(cols: list[np.ndarray], before: np.ndarray, blocks: int, step: int, block_rows: int, first: int, z0: int) -> list[np.ndarray]:
    """One level that links whole blocks, for the offsets from ``first`` on; arrays are (blocks, offsets) end to end."""
    width = len(cols[0]) // blocks
    half, start = step * block_rows, np.arange(0, blocks, 2 * step)
    z = (z0 + before[start]) % (2 * half)
    m = before[start + step] - before[start]
    i = (np.arange(step)[:, None] * block_rows + first + np.arange(width)[None, :]).reshape(-1)
    return _halves(cols, rotation_bits(z, m, half, i), len(start), step * width)


def lexi_greater(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Whether rows of a come after rows of b by their lanes in order; all lanes are read whatever the first ones say."""
    more, same = np.zeros(a[0].shape, dtype=bool), np.ones(a[0].shape, dtype=bool)
    for x, y in zip(a, b, strict=True):
        more |= same & (x > y)
        same &= x == y
    return more


def bitonic_lanes(lanes: list[np.ndarray], cols: list[np.ndarray], stages: list[tuple[int, int]], index: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Comparators of the given (stage, distance in slots of this array) over keys in lanes; ``index`` is each slot's global place.

    Lanes and columns move together.
    """
    n, k = len(lanes[0]), len(lanes)
    every = [*lanes, *cols]
    for stage, gap in stages:
        shape = (n // (2 * gap), 2, gap)
        up = (index.reshape(shape)[:, 0] & stage) == 0
        keys = [v.reshape(shape) for v in every[:k]]
        low, high = [v[:, 0] for v in keys], [v[:, 1] for v in keys]
        c = np.where(up, lexi_greater(low, high), lexi_greater(high, low))
        every = _halves(every, c, shape[0], gap)
    return every[:k], every[k:]


def bitonic_levels(rank: np.ndarray, cols: list[np.ndarray], stages: list[tuple[int, int]], index: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """As bitonic_lanes, for keys of one lane."""
    (rank,), cols = bitonic_lanes([rank], cols, stages, index)
    return rank, cols


def copy_down(cols: list[np.ndarray], fresh: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Each row takes the values of the last fresh row at or before it, by doubling: log n passes over all slots. Also whether there is one."""
    has, out, d = fresh.copy(), [c.copy() for c in cols], 1
    while d < len(has):
        for k, c in enumerate(out):
            moved = c.copy()
            moved[d:] = np.where(has[d:], c[d:], c[:-d])
            out[k] = moved
        now = has.copy()
        now[d:] |= has[:-d]
        has, d = now, 2 * d
    return out, has


def spread_any(cols: list[np.ndarray], dest: np.ndarray, real: np.ndarray, z0: int = 0) -> list[np.ndarray]:
    """Rows that lie together in order at the front go to slots ``dest``, for any length, without padding.

    A length that is no power of two is split into a remainder and a last part of the largest power of two. Where a row of the first
    part is bound for the second, it changes sides in one level of masked swaps; the last part is spread by levels and the
    remainder in the same way again. ``dest`` and ``real`` are by row; rows that are not real come last.
    """
    n = len(real)
    taken = np.zeros(n, dtype=bool)
    taken[dest[real]] = True
    return _spread_taken(cols, taken)


def _spread_taken(cols: list[np.ndarray], taken: np.ndarray) -> list[np.ndarray]:
    """Rows together at the front, as many as slots are taken, to the taken slots in order."""
    n = len(taken)
    big = 1 << (n.bit_length() - 1) if n else 0
    rest = n - big
    if n < 2:
        return cols
    if not rest:
        return spread_levels(cols, taken)
    # The first ``stay`` rows belong to the remainder in front; the others go to the last part, in order from its slot ``turn``.
    stay = count_marks(taken[:rest])
    swap = np.arange(rest) >= stay
    out = []
    for c in cols:
        # Slot i of the remainder faces slot i of the last part's end, so that rows stay in cyclic order there.
        a, b = swap_if(c[:rest], c[big : big + rest], swap)
        out.append(np.concatenate([a, c[rest:big], b]))
    # In the last part (slots rest..n) rows now begin, cyclically, at the place of row ``stay``.
    begin = (big - rest + stay if stay < rest else 0) if rest else 0
    left = _spread_taken([c[:rest] for c in out], taken[:rest])
    right = spread_levels([c[rest:] for c in out], taken[rest:], begin % big)
    return [np.concatenate([a, b]) for a, b in zip(left, right, strict=True)]


def bitonic_stages(n: int, least: int = 1, most: int | None = None) -> list[tuple[int, int]]:
    """(stage, gap) of the sorting network of n slots; only stages up to ``most`` and gaps from ``least``."""
    out, stage = [], 2
    while stage <= (most or n):
        gap = stage // 2
        while gap >= least:
            out.append((stage, gap))
            gap //= 2
        stage *= 2
    return out


def stride_route(cols: list[np.ndarray], dest: np.ndarray, real: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Rows to their destinations by strides from large to small, each level into a second buffer."""
    n = len(dest)
    move = np.where(real, dest - np.arange(n), 0)
    step = pow2(n)
    while step >= 1:
        go = real & (move >= step)
        at = np.flatnonzero(go)
        new_real, new_move = real & ~go, np.where(go, 0, move)
        new_cols = [c.copy() for c in cols]
        for new, old in zip(new_cols, cols, strict=True):
            new[at + step] = old[at]
        new_real[at + step], new_move[at + step] = True, move[at] - step
        cols, real, move = new_cols, new_real, new_move
        step //= 2
    return cols, real


def schedule_hash(kind: str, n: int) -> str:
    """Digest of every slot pair that a network of length n touches, in order."""
    h = hashlib.sha256(f"{kind}:{n}".encode())
    if kind == "bitonic":
        pairs = bitonic_stages(n)
    else:
        pairs = [(2 << k, 1 << k) for k in range(n.bit_length() - 1)]
        if kind == "spread":
            pairs = pairs[::-1]
    for stage, gap in pairs:
        low = np.arange(n).reshape(-1, 2, gap)[:, 0].reshape(-1)
        h.update(np.stack([low, low + gap]).astype("<i8").tobytes())
        h.update(str(stage).encode())
    return h.hexdigest()
