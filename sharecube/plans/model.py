"""What can be asked for."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class ShareSpec:
    """A share: ``measure`` by total_by and breakdown_by, over the same by total_by."""

    measure: str
    total_by: tuple[str, ...]
    breakdown_by: tuple[str, ...]
    alias: str = "pct"

    @property
    def keys(self) -> tuple[str, ...]:
        return (*self.total_by, *self.breakdown_by)


@dataclass(frozen=True)
class CubeSpec:
    """A percentage cube over ``dims``, whose order gives their codes."""

    dims: tuple[str, ...]
    measure: str
    exact: int | None = None


@dataclass(frozen=True)
class Threshold:
    """Wholes stay with more than so many rows, more than a fraction of all rows, or more than an amount."""

    min_rows: int | None = None
    fraction: float | None = None
    min_amount: float | None = None

    def rows(self, n: int) -> float:
        """The least count that does not suffice."""
        return max(self.min_rows or 0, (self.fraction or 0) * n)
