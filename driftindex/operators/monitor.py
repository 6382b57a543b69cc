"""Policies that say when a basis has gone stale."""

from __future__ import annotations

from dataclasses import dataclass, field

from .basis import Basis
from .gram import GramState


@dataclass
class Observation:
    """What is known at a checkpoint; ``precision`` is only measured for policies that ask for it."""

    rows: int
    updates: int
    state: GramState | None = None
    basis: Basis | None = None
    k: int = 0
    precision: float | None = None


class Policy:
    needs_precision = False
    needs_state = False

    def fires(self, seen: Observation) -> bool:
        raise NotImplementedError

    def reset(self, seen: Observation) -> None:
        """Called after a recomputation, and once at the start."""


class Never(Policy):
    def fires(self, seen: Observation) -> bool:
        return False


class EveryCheckpoint(Policy):
    def fires(self, seen: Observation) -> bool:
        return True


@dataclass
class PrecisionDrop(Policy):
    """Relative fall of the probe queries' precision below what it was after the last recomputation."""

    tol: float = 0.05
    best: float | None = None
    needs_precision = True

    def fires(self, seen: Observation) -> bool:
        return self.best is not None and seen.precision is not None and seen.precision < self.best * (1 - self.tol) - 1e-12

    def reset(self, seen: Observation) -> None:
        self.best = seen.precision


@dataclass
class VarianceShareDrop(Policy):
    """Fall of the share of energy (or variance) on the kept axes; read off the Gram state, without a scan."""

    tol: float = 0.05
    center: bool = True
    best: float | None = None
    needs_state = True

    def _share(self, seen: Observation) -> float:
        return seen.state.share(seen.basis.truncate(seen.k), self.center)

    def fires(self, seen: Observation) -> bool:
        return self.best is not None and self._share(seen) < self.best * (1 - self.tol) - 1e-12

    def reset(self, seen: Observation) -> None:
        self.best = self._share(seen)


@dataclass
class UpdateCount(Policy):
    """A number of inserts and deletes since the last recomputation."""

    n: int
    start: int = 0

    def fires(self, seen: Observation) -> bool:
        return seen.updates - self.start >= self.n

    def reset(self, seen: Observation) -> None:
        self.start = seen.updates


@dataclass
class GrowthFactor(Policy):
    """Each factor of the first size fires once, when it is reached."""

    factors: tuple[float, ...] = (8, 64)
    first: int | None = None
    done: set[float] = field(default_factory=set)

    def fires(self, seen: Observation) -> bool:
        return self.first is not None and any(seen.rows >= f * self.first for f in self.factors if f not in self.done)

    def reset(self, seen: Observation) -> None:
        if self.first is None:
            self.first = seen.rows
        self.done |= {f for f in self.factors if seen.rows >= f * self.first}
