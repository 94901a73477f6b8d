"""Parameters of the cluster model."""

from __future__ import annotations

from dataclasses import dataclass, replace

CRITERIA = frozenset({"size", "dead_path", "skip_budget", "edge"})
CONSTRAINTS = frozenset({"direction", "difference"})


@dataclass(frozen=True)
class ClusterParams:
    """``w`` window length, ``delta`` difference bound, ``gamma`` noise floor, ``nr`` least
    streams, ``nc`` least positions; readings are integers in the unit of delta and gamma.

    ``direction_basis``: 'raw' compares the signs of plain differences, 'flattened' those
    after the noise floor. ``constraints`` and ``pruning`` may be any subset of
    ``CONSTRAINTS`` and ``CRITERIA``. ``keep_dominated`` keeps stream sets that another set
    of the same time key contains.
    """

    w: int
    delta: int
    gamma: int
    nr: int
    nc: int
    direction_basis: str = "raw"
    constraints: frozenset[str] = CONSTRAINTS
    pruning: frozenset[str] = CRITERIA
    keep_dominated: bool = False
    max_entries: int = 2_000_000

    def __post_init__(self) -> None:
        if not 2 <= self.nc <= self.w or self.nr < 1 or self.delta < 0 or self.gamma < 0:
            raise ValueError(f"need 2 <= nc <= w, nr >= 1, delta and gamma >= 0: {self}")
        if self.direction_basis not in ("raw", "flattened") or not self.constraints <= CONSTRAINTS or not self.constraints or not self.pruning <= CRITERIA:
            raise ValueError(f"unknown option in {self}")

    @property
    def budget(self) -> int:
        """Positions that a pattern may jump over and still reach ``nc`` in some window."""
        return self.w - self.nc if "skip_budget" in self.pruning else self.w - 2

    @property
    def least(self) -> int:
        """Least size of a stored stream set."""
        return self.nr if "size" in self.pruning else 1

    def with_(self, **changes) -> ClusterParams:
        return replace(self, **changes)
