"""First-fit and best-fit decreasing in O(n log n) on implicit trees."""

from __future__ import annotations

import numpy as np


class Tournament:
    """Winner tree over bins in order of opening: each node holds the largest free capacity below it."""

    def __init__(self, bins: int, capacity: int) -> None:
        self.half = 1
        while self.half < max(1, bins):
            self.half *= 2
        self.most = [capacity] * (2 * self.half)

    def first_fit(self, size: int) -> int:
        """The first bin with room for ``size``, which it then takes up."""
        most, i = self.most, 1
        while i < self.half:
            i *= 2
            if most[i] < size:
                i += 1
        most[i] -= size
        found = i - self.half
        while i > 1:
            i //= 2
            a, b = most[2 * i], most[2 * i + 1]
            best = a if a >= b else b
            if most[i] == best:
                break
            most[i] = best
        return found


def decreasing(sizes: np.ndarray) -> np.ndarray:
    """Order from large to small; equal sizes keep their order."""
    return np.argsort(-np.asarray(sizes, dtype=np.int64), kind="stable")


def first_fit_decreasing(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """Bin of each item; items have 1 to ``capacity``."""
    out = np.zeros(len(sizes), dtype=np.int64)
    tree = Tournament(len(sizes), capacity)
    plain = np.asarray(sizes).tolist()
    for i in decreasing(sizes).tolist():
        out[i] = tree.first_fit(plain[i])
    return out


class CapacityTree:
    """Segment tree over free capacities 0..capacity: counts open bins, finds the tightest that fits."""

    def __init__(self, capacity: int) -> None:
        self.half = 1
        while self.half < capacity + 1:
            self.half *= 2
        self.some = [0] * (2 * self.half)
        self.bins: list[list[int]] = [[] for _ in range(capacity + 1)]

    def put(self, free: int, which: int) -> None:
        self.bins[free].append(which)
        i = free + self.half
        while i:
            self.some[i] += 1
            i //= 2

    def take(self, size: int) -> tuple[int, int]:
        """(free, bin) of the least free capacity of at least ``size``; (-1, -1) if there is none."""
        some, i = self.some, size + self.half
        if not some[i]:
            while i > 1 and (i & 1 or not some[i + 1]):
                i //= 2
            if i <= 1:
                return -1, -1
            i += 1
            while i < self.half:
                i *= 2
                if not some[i]:
                    i += 1
        free = i - self.half
        which = self.bins[free].pop()
        while i:
            some[i] -= 1
            i //= 2
        return free, which


def best_fit_decreasing(sizes: np.ndarray, capacity: int) -> np.ndarray:
    """Bin of each item; items have 1 to ``capacity``."""
    out = np.zeros(len(sizes), dtype=np.int64)
    tree, opened = CapacityTree(capacity), 0
    plain = np.asarray(sizes).tolist()
    for i in decreasing(sizes).tolist():
        size = plain[i]
        free, which = tree.take(size)
        if which < 0:
            free, which, opened = capacity, opened, opened + 1
        out[i] = which
        if free > size:
            tree.put(free - size, which)
    return out


def offsets_in_bins(bins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Where each item begins in its bin, items of a bin in input order, without gaps."""
    order = np.argsort(bins, kind="stable")
    run = np.cumsum(np.asarray(sizes, dtype=np.int64)[order])
    before = run - np.asarray(sizes, dtype=np.int64)[order]
    b = np.asarray(bins)[order]
    first = np.ones(len(b), dtype=bool)
    first[1:] = b[1:] != b[:-1]
    base = before[first][np.cumsum(first) - 1] if len(b) else before
    out = np.zeros(len(b), dtype=np.int64)
    out[order] = before - base
    return out
