"""Published sizes."""

from __future__ import annotations

from dataclasses import dataclass


def published_size(d: int, pad: str | tuple[str, int] = "exact", worst: int | None = None) -> int:
    """What is published for a true size d: itself, the least power of x that is no less, or the worst case. 0 stays 0 under a power."""
    if pad == "exact":
        return d
    if pad == "worst":
        if worst is None:
            raise ValueError("the worst case needs the input sizes")
        return worst
    kind, x = pad
    if kind != "pow" or x < 2:
        raise ValueError(f"no such padding: {pad!r}")
    size = 1
    while size < d:
        size *= x
    return size if d else 0


@dataclass(frozen=True)
class Leakage:
    """What an operator makes public: its input sizes, and the size of its output as published."""

    operator: str
    d_in: tuple[int, ...]
    d_out: int | None
    pad: str = "exact"


def pad_ratio(d: int, published: int) -> float:
    return published / d if d else 1.0
