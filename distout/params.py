"""Problem parameters."""

from __future__ import annotations

from dataclasses import dataclass

METRICS = ("l2", "l1", "linf")


@dataclass(frozen=True)
class OutlierParams:
    """A point is an outlier if fewer than ``k`` other points lie within distance ``r`` (closed ball).

    Points are told apart by row, not by place: coincident points are neighbours. ``count_self``
    lets a point count itself, which equals asking for ``k - 1`` others.
    """

    r: float
    k: int
    metric: str = "l2"
    count_self: bool = False

    def __post_init__(self):
        if not self.r > 0:
            raise ValueError("r must be positive")
        if self.k < 0:
            raise ValueError("k must not be negative")
        if self.metric not in METRICS:
            raise ValueError(f"metric must be one of {METRICS}")

    @property
    def others(self) -> int:
        """Other points a point needs to be no outlier."""
        return self.k - 1 if self.count_self else self.k
