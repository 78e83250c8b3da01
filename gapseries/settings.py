"""Parameters of the convergence engine in one place."""

from __future__ import annotations

from dataclasses import dataclass
from statistics import NormalDist


@dataclass(frozen=True)
class Settings:
    """Defaults of every method; exact and approximate strategies test at their own levels."""

    alpha_exact: float = 0.05
    alpha_approximate: float = 0.25
    gap_variance: str = "as_ties"
    matching: str = "per_probe"
    overlap_min: float = 0.5
    structure_min: float = 0.5
    min_points: int = 3
    min_points_strict: int = 2
    short_points: int = 5
    w_value: float = 1.0
    w_imputed: float = 1.0
    w_masked: float = 0.0
    codebook: int = 32
    alphabet: int = 2
    segments: int = 2
    batch: int = 33
    knn_factor: int = 10
    rank_weights: tuple[float, float, float] = (1 / 3, 1 / 3, 1 / 3)
    skip_share: float = 0.2
    keep: float = 0.4
    sample_share: float = 0.1
    leaves: int = 16


DEFAULT = Settings()


def z_critical(alpha: float, sided: str = "two") -> float:
    """Normal quantile beyond which a trend is significant."""
    return NormalDist().inv_cdf(1 - alpha / 2 if sided == "two" else 1 - alpha)
