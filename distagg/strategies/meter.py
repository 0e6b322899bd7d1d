"""Bounds of the kernels, and what a kernel has read, held and emitted."""

from __future__ import annotations

from dataclasses import dataclass

from distagg.algebra.spec import BudgetExceeded


@dataclass
class Meter:
    """Rows in, partials out, and the most rows or states held at once."""

    rows: int = 0
    partials: int = 0
    peak: int = 0

    def hold(self, now: int, budget: int | None, strategy: str) -> None:
        if now > self.peak:
            self.peak = now
            if budget is not None and now > budget:
                raise BudgetExceeded(f"{strategy} would hold {now} of at most {budget}")


@dataclass(frozen=True)
class Options:
    """Bounds of the kernels."""

    chunk_rows: int = 4096
    parallel_chunks: int = 1
    slots: int = 16_384
    budget_rows: int | None = None
    max_group_rows: int = 100_000
    watch_rows: int = 100_000
    worth: float = 1.25

    def gives_up(self, rows: int, states: int) -> bool:
        """Whether a watched full table should go: it is over the budget, or reduces too little."""
        over = self.budget_rows is not None and states > self.budget_rows
        return over or (rows >= self.watch_rows and rows < self.worth * states)
