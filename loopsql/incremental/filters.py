"""Delta filters: which small changes are not passed on.

Filtering makes loops shorter and results approximate.  ``keeps(delta, i)`` marks the rows of
iteration i's delta that are kept.

Tie rule: sizes are compared in units of the threshold, rounded to nine digits, so a change whose
exact size is the threshold is kept whatever the order in which its sum was added up.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def reaches(size: Column, eps: float) -> Column:
    """Whether a size is at least the threshold, under the tie rule."""
    return F.round(size / F.lit(float(eps)), 9) >= 1.0 if eps > 0 else F.lit(True)


class Filter:
    carries = False  # whether dropped rows are added up until they count
    freezes = False  # whether a dropped key stays dropped until the next check

    def keeps(self, delta: Column, iteration: int) -> Column:
        raise NotImplementedError


@dataclass(frozen=True)
class NoFilter(Filter):
    """All changes are passed on: the result is exact."""

    def keeps(self, delta: Column, iteration: int) -> Column:
        return F.lit(True)


@dataclass(frozen=True)
class ThresholdFilter(Filter):
    """Changes that the convergence condition calls converged are dropped.

    ``reference``: in a loop with a nearest lookup, a row's move is measured from its previous
    place (``previous``) or from the place last passed on (``propagated``).
    """

    eps: float
    reference: str = "previous"

    def keeps(self, delta: Column, iteration: int) -> Column:
        return reaches(F.abs(delta), self.eps)


@dataclass(frozen=True)
class ScheduledFilter(Filter):
    """A threshold that depends on the iteration."""

    eps_at: Callable[[int], float]

    def keeps(self, delta: Column, iteration: int) -> Column:
        return reaches(F.abs(delta), self.eps_at(iteration))


@dataclass(frozen=True)
class AdaptiveFreeze(Filter):
    """Adaptive ranking: a key whose change falls below the threshold is frozen.

    While it is frozen its changes are added up and none is passed on, however large they become.
    Every ``period`` iterations all keys are checked: what a frozen key has added up is passed on
    and the key thawed if it reaches the threshold, else the key stays frozen with its sum.
    """

    eps: float
    period: int = 4
    carries = True
    freezes = True

    def checks(self, iteration: int) -> bool:
        return iteration % self.period == 0

    def keeps(self, delta: Column, iteration: int) -> Column:
        return reaches(F.abs(delta), self.eps)


@dataclass(frozen=True)
class CarryFilter(Filter):
    """Dropped changes are added up for each key, and passed on when their sum reaches the threshold."""

    eps: float
    carries = True

    def keeps(self, delta: Column, iteration: int) -> Column:
        return reaches(F.abs(delta), self.eps)
