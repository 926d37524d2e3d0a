"""Cost models of the two local detectors, in distance comparisons and index operations.

``volume`` is the domain a part covers, ``n`` its points. The scan detector draws candidates at random
until ``k`` hits; the cell detector indexes all points and falls back to scanning where cells decide
nothing. The models hold for any dimension and metric; in two dimensions under l2 the density
thresholds are 8k/(9 r^2) and 8k/(49 r^2).
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..params import OutlierParams
from .geometry import ball_volume, cell_side, wide_layers


def hit_probability(volume: float, p: OutlierParams, d: int = 2) -> float:
    """Chance that a random point of the part lies in a given ball."""
    return ball_volume(p.r, d, p.metric) / volume if volume > 0 else math.inf


def expected_draws(volume: float, p: OutlierParams, d: int = 2) -> float:
    """Mean number of draws up to the k-th hit (negative binomial)."""
    return p.k / hit_probability(volume, p, d) if volume > 0 else 0.0


def scan_cost(n: float, volume: float, p: OutlierParams, d: int = 2, capped: bool = False, candidates: float | None = None) -> float:
    """Expected comparisons of a scan. ``capped``: no point can draw more than the other candidates there
    are (``candidates``: points of the part and of its support band)."""
    draws = expected_draws(volume, p, d)
    if capped:
        draws = min(draws, max(0.0, (n if candidates is None else candidates) - 1))
    return n * draws


def density_bounds(p: OutlierParams, d: int = 2) -> tuple[float, float]:
    """(dense, sparse): from ``dense`` on the inner block is expected to hold k points; under ``sparse``
    the wide block is expected to hold fewer."""
    cell = cell_side(p.r, d, p.metric) ** d
    return p.k / (3**d * cell), p.k / ((2 * wide_layers(p.r, d, p.metric) + 1) ** d * cell)


def regime(n: float, volume: float, p: OutlierParams, d: int = 2) -> str:
    dense, sparse = density_bounds(p, d)
    rho = n / volume if volume > 0 else (math.inf if n else 0.0)
    return "dense" if rho >= dense else "sparse" if rho < sparse else "middle"


def cell_cost(n: float, volume: float, p: OutlierParams, d: int = 2, capped: bool = False) -> float:
    """Indexing alone where cells decide, indexing and scanning between."""
    return n + (scan_cost(n, volume, p, d, capped) if regime(n, volume, p, d) == "middle" else 0.0)


def ring_cost(n: float, volume: float, p: OutlierParams, d: int = 2) -> float:
    """Cell detector whose undecided points look at their wide block only. The undecided share follows from
    Poisson counts of the two blocks."""
    if n <= 0 or volume <= 0:
        return float(n)
    cell = cell_side(p.r, d, p.metric) ** d
    rho = n / volume
    wide = rho * (2 * wide_layers(p.r, d, p.metric) + 1) ** d * cell
    undecided = max(0.0, _poisson_below(p.k, rho * 3**d * cell) - _poisson_below(p.k, wide))
    return n + n * undecided * wide


def _poisson_below(k: int, mean: float) -> float:
    """P(X < k) for Poisson X."""
    if mean > 700:
        return 0.0
    term, total = math.exp(-mean), 0.0
    for i in range(k):
        total += term
        term *= mean / (i + 1)
    return min(1.0, total)


def choose(n: float, volume: float, p: OutlierParams, d: int = 2) -> str:
    """Detector by density regime."""
    return "scan" if regime(n, volume, p, d) == "middle" else "cell"


def model(algo: str, n: float, volume: float, p: OutlierParams, d: int = 2, fallback: str = "part", capped: bool = False) -> float:
    if algo == "scan":
        return scan_cost(n, volume, p, d, capped)
    return ring_cost(n, volume, p, d) if fallback == "ring" else cell_cost(n, volume, p, d, capped)


def model_with_support(algo: str, n: float, support: float, grown: float, p: OutlierParams, d: int = 2, fallback: str = "part") -> float:
    """Cost of judging ``n`` core points among their own and ``support`` points of the band around the part: ``grown``
    is the volume of the part and its band. Candidates are drawn from both, the index holds both, only core points ask."""
    held = n + support
    if held <= 0:
        return 0.0
    draws = min(expected_draws(grown, p, d), max(0.0, held - 1))
    if algo == "scan":
        return n * draws
    if fallback == "ring":
        return held + (ring_cost(held, grown, p, d) - held) * n / held
    return held + (n * draws if regime(held, grown, p, d) == "middle" else 0.0)


def scan_cost_expr(n: Column, volume: Column, p: OutlierParams, d: int = 2) -> Column:
    return n * F.lit(float(p.k)) * volume / F.lit(ball_volume(p.r, d, p.metric))


def cell_cost_expr(n: Column, volume: Column, p: OutlierParams, d: int = 2) -> Column:
    dense, sparse = density_bounds(p, d)
    decided = (n / volume >= dense) | (n / volume < sparse)
    return F.when(decided, n.cast("double")).otherwise(n + scan_cost_expr(n, volume, p, d))


def choose_expr(n: Column, volume: Column, p: OutlierParams, d: int = 2) -> Column:
    dense, sparse = density_bounds(p, d)
    return F.when((n / volume >= dense) | (n / volume < sparse), "cell").otherwise("scan")


def calibrate(runs: list[tuple[float, float, float]]) -> tuple[float, float]:
    """(seconds a comparison, seconds an indexed point) by least squares from measured
    (comparisons, indexed points, seconds)."""
    a = np.array([[c, i] for c, i, _ in runs], float)
    got = np.linalg.lstsq(a, np.array([s for _, _, s in runs], float), rcond=None)[0]
    return float(max(got[0], 0.0)), float(max(got[1], 0.0))
