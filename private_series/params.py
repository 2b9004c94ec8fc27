"""Parameters of runs, with the values of the reference experiments as defaults."""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class ClusterParams:
    k: int = 50
    max_iterations: int = 10
    theta: float = 1e-4
    metric: str = "max"  # or "mean"
    seed: int = 42


@dataclass(frozen=True)
class PrivacyParams:
    epsilon: float = math.log(2)
    delta: float = 0.995
    strategy: str = "G"  # halving; "GF" stepped halving; "UF" capped uniform; "uniform"; or a registered name
    floor: int = 4
    cap: int = 5
    d_min: float = 0.0
    d_max: float = 1.0
    count_budget: str = "joint"  # "split": share of epsilon for the count; "independent": epsilon for each
    count_share: float = 0.1
    smoothing: int | None = None  # window minus one, even; None: off
    contributions: int = 1  # series that one person may own; sensitivities are that many times one series'


@dataclass(frozen=True)
class GossipParams:
    rounds: int = 47
    view: int = 30
    churn: float = 0.0
    rounds_per_shuffle: int = 4
    seed: int = 42


@dataclass(frozen=True)
class CryptoParams:
    bits: int = 1024
    s: int = 1
    shares: int = 5
    threshold: int = 3
    digits: int = 6


#: Sensitivities quoted for the two experiment sets: 24 values up to 80, and 20 values up to 50.
ELECTRICITY_SENSITIVITY, GROWTH_SENSITIVITY = 24 * 80, 20 * 50


def default_window(n: int) -> int:
    """Smoothing window minus one: a fifth of the series, made even."""
    return 2 * round(0.2 * n / 2)
