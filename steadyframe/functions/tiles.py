"""Blocks of a join's slots from whole sides by shifts and masks: which slots are touched, and in which order, follows from lengths alone.

Rows are words (words, rows). What lies behind a block's first slot is rolled to the front by log n masked passes. Left rows move apart to where they begin
and fill the slots behind them by sums of differences. Right rows of a key form a tile that is repeated: all tiles of a block are doubled together, again and
again, so a block of n slots takes about n log n moves of words and no sort.
"""

from __future__ import annotations

import numpy as np

from .nets import pow2

#: Bits of a number of slots in a block, so at most 2^20 of them: three numbers share a word.
FIELD = 21
MASK = np.uint64((1 << FIELD) - 1)


def _all(yes: np.ndarray) -> np.ndarray:
    """Words of ones where it holds, else of zeros."""
    return np.uint64(0) - np.asarray(yes).astype(np.uint64)


def _either(yes, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return b ^ ((a ^ b) & _all(yes))


def rolled(words: np.ndarray, by: int) -> np.ndarray:
    """The first ``by`` rows behind the others; as many passes whatever ``by`` is. A power of two of rows."""
    for j in range(words.shape[1].bit_length() - 1):
        words = _either(by >> j & 1, np.roll(words, -(1 << j), axis=1), words)
    return words


def pushed(words: np.ndarray) -> np.ndarray:
    """Each row as far to the right as its last word says, in place, large strides first; what it leaves is 0.

    Rows keep their order and none goes less far than the one before it, or those that go as far stay in a range of their own; slots without a row are 0.
    """
    n, by = words.shape[1], words[-1]
    spare = np.empty(n, dtype=np.uint64)
    for j in reversed(range(n.bit_length() - 1)):
        step = 1 << j
        goes = np.uint64(0) - (by >> np.uint64(j) & np.uint64(1))
        for w in words:
            gone = np.bitwise_and(w, goes, out=spare)
            w ^= gone
            w[step:] |= gone[:-step]
    return words


def _sized(words: np.ndarray, n: int) -> np.ndarray:
    """The first n rows, or zeros behind."""
    if words.shape[1] >= n:
        return words[:, :n].copy()
    return np.concatenate([words, np.zeros((len(words), n - words.shape[1]), dtype=np.uint64)], axis=1)


def left_slots(rows: np.ndarray, begins: np.ndarray, lo: int, n: int) -> np.ndarray:
    """For n slots (a power of two) from ``lo`` on, the last row that begins at or before each; rows are in order of where they begin, those that never do last."""
    size, k = pow2(max(rows.shape[1], 1)), len(rows)
    begins = np.concatenate([begins, np.full(size - len(begins), np.iinfo(np.int64).max)])
    first = max(int((begins <= lo).sum()) - 1, 0)
    words = rolled(np.concatenate([_sized(rows, size), begins.view(np.uint64)[None]]), first)
    at, place = words[k].view(np.int64), np.arange(size)
    real = (at < lo + n) & (place < size - first)
    words[k] = (np.maximum(at, lo) - lo - place).view(np.uint64)
    words[:k, 1:] -= words[:k, :-1].copy()
    words = pushed(_sized(words & _all(real), n))
    return np.cumsum(words[:k], axis=1, dtype=np.uint64)


def right_slots(rows: np.ndarray, runs: np.ndarray, lo: int, n: int, most: int) -> np.ndarray:
    """For n slots (a power of two, 2^20 at most) from ``lo`` on, the right row of each.

    ``runs`` has for each row, in order of key: the slot where its key begins, how many right rows the key has, how many slots, and the row's number among
    the key's (int64; no slots: the row is in none). A key has at most ``most`` times as many slots as right rows.
    """
    size, k = pow2(max(rows.shape[1], 1)), len(rows)
    words = _sized(np.concatenate([rows, runs.view(np.uint64)]), size)
    begin, _, slots, _ = words[k:].view(np.int64)
    words = rolled(words, int(((slots > 0) & (begin + slots <= lo)).sum()) % size)
    place = np.arange(size)
    # The first key may have begun before: its tile starts at another row, unless all that is left is the end of its last tile.
    begin0, b0, slots0, _ = (int(x) for x in words[k:, 0].view(np.int64))
    turn = max(lo - begin0, 0) % max(b0, 1)
    ends = slots0 - max(lo - begin0, 0) <= b0 - turn
    ahead, behind = rolled(words, turn), rolled(words, (turn - b0) % size)
    turned = _either(place < b0 - turn, ahead, _either(place < b0, behind, words))
    words = _either(ends, ahead, turned)
    head = b0 - turn * ends
    begin, b, slots, own = words[k:].view(np.int64)
    length = np.clip(np.minimum(begin + slots, lo + n) - np.maximum(begin, lo), 0, n)
    length *= ~((begin == begin0) & (place >= head))
    own = np.where(place < head, place, own)
    real = (length > 0) & (own < length)
    control = np.minimum(b, n) | length << FIELD | np.minimum(own, n) << 2 * FIELD
    words = np.concatenate([words[:k], control.view(np.uint64)[None], np.zeros((1, size), dtype=np.uint64)]) & _all(real)
    words = _sized(words, min(size, n))

    def numbers(more: int):
        """Of each slot: tile length, slots of its key and its place among them; slots of its key now, tiles as yet, slots after the next doubling."""
        b, length, own = ((words[k] >> np.uint64(FIELD * i) & MASK).view(np.int64) for i in range(3))
        tiles = -(-length // np.maximum(b, 1))
        now, then = tiles + (2 << more) - 1 >> more + 1, tiles + (1 << more) - 1 >> more
        return b, length, own, np.minimum(length, now * b), now, np.minimum(length, then * b)

    doublings = (max(min(most, n), 1) - 1).bit_length()
    for more in reversed(range(doublings)):
        words = _sized(words, max(words.shape[1], pow2(min(n, (n >> more) + rows.shape[1]))))
        _, length, own, have, _, want = numbers(more)
        grown = want - have
        words[k + 1] = ((np.cumsum(grown * (own == 0)) - grown) * (length > 0)).view(np.uint64)
        words = pushed(words)
        b, length, own, _, now, want = numbers(more)
        far = now * b
        copies = words & _all((length > 0) & (own + far < want))
        held = _all(copies[k] > 0)
        copies[k] += far.view(np.uint64) << np.uint64(2 * FIELD) & held
        copies[k + 1] = far.view(np.uint64) & held
        words[k + 1] = 0
        words |= pushed(copies)
    return _sized(words[:k], n)
