"""Privacy-budget strategies and the ledger."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_custom: dict[str, Callable[[int, float], float]] = {}


def register_strategy(name: str, share: Callable[[int, float], float]) -> None:
    """share(iteration from 1, epsilon) -> what the iteration gets."""
    _custom[name] = share


def budget(strategy: str, i: int, eps: float, n_it: int = 10, floor: int = 4, cap: int = 5) -> float:
    """What iteration i (from 1) gets of eps."""
    if strategy == "uniform":
        return eps / n_it
    if strategy == "G":
        return eps / 2**i
    if strategy == "GF":
        return eps / (floor * 2 ** math.ceil(i / floor))
    if strategy == "UF":
        return eps / cap if i <= cap else 0.0
    return _custom[strategy](i, eps)


def budget_expr(strategy: str, i: Column, eps: float, n_it: int = 10, floor: int = 4, cap: int = 5) -> Column:
    """The same as a Column over the iteration number."""
    e = F.lit(float(eps))
    return {
        "uniform": e / n_it,
        "G": e / F.pow(F.lit(2.0), i),
        "GF": e / (F.lit(float(floor)) * F.pow(F.lit(2.0), F.ceil(i / floor))),
        "UF": F.when(i <= cap, e / cap).otherwise(0.0),
    }[strategy]


def compose(releases: list[tuple[float, float]]) -> tuple[float, float]:
    """Sequential composition: the epsilons add, the probabilities that they hold multiply."""
    return sum(e for e, _ in releases), math.prod(d for _, d in releases)


class OverBudget(RuntimeError):
    pass


@dataclass
class PrivacyLedger:
    """Spending record that refuses to go over its budget."""

    epsilon: float
    rows: list[tuple[int, str, float, float, float]] = field(default_factory=list)

    @property
    def spent(self) -> float:
        return math.fsum(r[2] for r in self.rows)

    def charge(self, iteration: int, eps: float, strategy: str = "", delta: float = 1.0) -> None:
        if eps < 0 or self.spent + eps > self.epsilon * (1 + 1e-12):
            raise OverBudget(f"{eps} on top of {self.spent} exceeds {self.epsilon}")
        self.rows.append((iteration, strategy, eps, delta, self.spent + eps))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "iteration int, strategy string, eps double, delta double, cum_eps double")
