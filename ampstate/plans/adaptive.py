"""When compressed blocks outgrow their budget, the error bound moves to the next looser level."""

from __future__ import annotations

from dataclasses import dataclass

from ampstate.schema import LEVELS


class BudgetExceeded(RuntimeError):
    """The budget can't be met at the loosest level."""


@dataclass(frozen=True)
class Policy:
    """budget_bytes for all compressed blocks; levels from lossless on.

    scope 'rank': each rank holds its share of the budget and moves alone, inside its task. scope 'global': the sum decides
    and all move together, one look at the metrics a stage. timing 'same_step' codes a stage anew at the looser level until
    it fits, 'next_step' lets it stand and loosens from the next one on.
    """

    budget_bytes: int | None = None
    levels: tuple[float, ...] = LEVELS
    scope: str = "rank"
    timing: str = "same_step"
    on_exhausted: str = "raise"
    start: int = 0

    @staticmethod
    def fixed(delta: float) -> Policy:
        return Policy(None, (delta,))

    def rank_budget(self, ranks: int, raw_pair: int) -> int | None:
        """A rank's share, less the two raw blocks it works on."""
        return None if self.budget_bytes is None else max(0, self.budget_bytes // ranks - raw_pair)
