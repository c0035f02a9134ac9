"""Chains of operators, with a choice of which intermediate sizes are published."""

from __future__ import annotations

from pyspark.sql import Column

from ..functions.padding import Leakage
from ..operators.aggregate import group_agg
from ..operators.filters import select_rows
from ..operators.join import join_fk, join_many
from ..operators.layout import SteadyTable


class Pipeline:
    """Operators in the caller's order. reveal='each' cuts at every step and publishes the sizes; 'final' cuts only the
    last group-by; 'none' never cuts, so that nothing but input sizes is ever public (a many-to-many join pads to the worst case)."""

    def __init__(self, reveal: str = "each", pad: str | tuple[str, int] = "exact") -> None:
        if reveal not in ("each", "final", "none"):
            raise ValueError(f"no such choice: {reveal}")
        self.reveal, self.pad = reveal, pad
        self.leaks: list[Leakage] = []

    def _note(self, name: str, inputs: tuple[int, ...], out: SteadyTable, shown: bool) -> SteadyTable:
        self.leaks.append(Leakage(name, inputs, out.n if shown else None, str(self.pad)))
        return out

    def filter(self, t: SteadyTable, pred: Column) -> SteadyTable:
        cut = self.reveal == "each"
        return self._note("filter", (t.n,), select_rows(t, pred, truncate=cut, pad=self.pad), cut)

    def join_fk(self, primary: SteadyTable, foreign: SteadyTable, on: list[str] | str) -> SteadyTable:
        return self._note("join_fk", (primary.n, foreign.n), join_fk(primary, foreign, on), False)

    def join_many(self, a: SteadyTable, b: SteadyTable, on: list[str] | str) -> SteadyTable:
        pad = "worst" if self.reveal == "none" else self.pad
        return self._note("join_many", (a.n, b.n), join_many(a, b, on, pad=pad), pad != "worst")

    def group(self, t: SteadyTable, by: list[str], aggs: dict, last: bool = True) -> SteadyTable:
        cut = self.reveal == "each" or (self.reveal == "final" and last)
        return self._note("group", (t.n,), group_agg(t, by, aggs, truncate=cut, pad=self.pad), cut and bool(by))

    def published(self) -> list[Leakage]:
        return self.leaks
