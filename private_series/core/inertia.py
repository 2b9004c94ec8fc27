"""Inertia, before and after perturbation, from per-cluster totals alone."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pre_inertia(sums: np.ndarray, counts: np.ndarray, squares: np.ndarray) -> float:
    """Mean squared distance to the exact means of the clusters."""
    t = counts.sum()
    return float((squares - (sums**2).sum(1) / counts).sum() / t) if t else float("nan")


def post_inertia(sums: np.ndarray, counts: np.ndarray, squares: np.ndarray, means: np.ndarray, kept: np.ndarray, aberrant: str = "exclude_members") -> float:
    """The same clusters measured to the released means, without reassignment.

    Clusters whose mean was dropped leave with their members, or (aberrant="keep") count with their exact mean.
    """
    to_means = squares - 2 * (sums * means).sum(1) + counts * (means**2).sum(1)
    if aberrant == "keep":
        exact = squares - (sums**2).sum(1) / counts
        return float(np.where(kept, to_means, exact).sum() / counts.sum())
    t = counts[kept].sum()
    return float(to_means[kept].sum() / t) if t else float("nan")


def inter_inertia(centroids: np.ndarray, counts: np.ndarray, g: np.ndarray) -> float:
    """Weighted squared distance of centroids to the centre of all series; counts may be noisy."""
    w = np.maximum(counts, 0)
    return float((w * ((centroids - g) ** 2).sum(1)).sum() / w.sum()) if w.sum() else float("nan")


def full_inertia(series: DataFrame, n: int) -> float:
    """Mean squared distance to the centre of all series: constant over runs, one scan."""
    v = F.col("values")
    r = series.agg(F.avg(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)).alias("q"), *[F.avg(v[j]).alias(f"m{j}") for j in range(n)]).first()
    return float(r["q"] - sum(r[f"m{j}"] ** 2 for j in range(n))) if r["q"] is not None else float("nan")


def full_of_totals(sums: np.ndarray, counts: np.ndarray, squares: np.ndarray) -> float:
    """The same from the totals (of one cluster or several) of all series."""
    t = counts.sum()
    return float(squares.sum() / t - ((sums.sum(0) / t) ** 2).sum()) if t else float("nan")


def global_center(series: DataFrame, n: int) -> np.ndarray:
    r = series.agg(*[F.avg(F.col("values")[j]) for j in range(n)]).first()
    return np.array([float("nan") if x is None else x for x in r], float)


def best_iteration(trace: DataFrame) -> DataFrame:
    """Lowest inertia before perturbation of each run, and the inertia after it at that iteration."""
    return trace.groupBy("run").agg(F.min(F.struct("pre_inertia", "iteration", "post_inertia")).alias("b")).select("run", "b.*")


def summarise_runs(traces: DataFrame) -> DataFrame:
    """Mean over repetitions and half the width of the 95 % confidence interval."""
    half = lambda c: 1.96 * F.stddev(c) / F.sqrt(F.count(c))
    return traces.groupBy("label", "iteration").agg(F.avg("pre_inertia").alias("pre_mean"), half("pre_inertia").alias("pre_half"), F.avg("n_centroids").alias("centroids_mean"), half("n_centroids").alias("centroids_half"))
