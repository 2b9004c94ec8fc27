"""Laplace noise, central and from per-device shares."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from private_series.params import PrivacyParams
from private_series.prng import laplace_py, u01_py


def sum_sensitivity(n: int, d_min: float, d_max: float) -> float:
    """Most that one series moves the sum vector in L1: n times the larger end of the range."""
    return n * max(abs(d_min), abs(d_max))


def scales(n: int, p: PrivacyParams, eps: float) -> tuple[float, float]:
    """Laplace scales of the sum's entries and of the count, under the split of eps between them."""
    c = p.contributions
    s = sum_sensitivity(n, p.d_min, p.d_max) * c
    if p.count_budget == "joint":  # one release of n + 1 entries
        return (s + c) / eps, (s + c) / eps
    if p.count_budget == "split":
        return s / (eps * (1 - p.count_share)), c / (eps * p.count_share)
    return s / eps, c / eps  # costs 2 eps in all


def perturb_totals(sums: np.ndarray, counts: np.ndarray, scale: tuple[float, float], rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    return sums + rng.laplace(0, scale[0], sums.shape), counts + rng.laplace(0, scale[1], counts.shape)


def perturb_portable(ids: list[int], sums: np.ndarray, counts: np.ndarray, scale: tuple[float, float], key: str) -> tuple[np.ndarray, np.ndarray]:
    """The same with uniforms that SQL can draw too: key:cluster:entry, entry n for the count."""
    k, n = sums.shape
    draw = lambda c, j, b: laplace_py(u01_py(key, ids[c], j), b)
    noise = np.array([[draw(c, j, scale[0]) for j in range(n)] for c in range(k)]).reshape(k, n)
    return sums + noise, counts + np.array([draw(c, n, scale[1]) for c in range(k)])


def draw_noise_share(n_shares: int, scale: float, shape, rng: np.random.Generator) -> np.ndarray:
    """Difference of two Gamma(1/n_shares, scale) draws; n_shares of them sum to one Laplace(scale)."""
    return rng.gamma(1.0 / n_shares, scale, shape) - rng.gamma(1.0 / n_shares, scale, shape)


def noise_shares(participants: DataFrame, n_shares: int, scale: float, dims: int, seed: int | None = None) -> DataFrame:
    """(participant_id, share ARRAY<DOUBLE>): one share a device, drawn where the device is.

    A seed makes draws repeatable by (seed, participant); without one they come from the system's entropy.
    """

    def draw(batches):
        for b in batches:
            ids = b.column(0).to_pylist()
            rows = [draw_noise_share(n_shares, scale, dims, np.random.default_rng(None if seed is None else [seed, i & (2**63 - 1)])) for i in ids]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([r.tolist() for r in rows], pa.list_(pa.float64()))], ["participant_id", "share"])

    return participants.select(F.col("participant_id").cast("long")).mapInArrow(draw, "participant_id long, share array<double>")


def laplace_from_shares(shares: DataFrame, dims: int) -> DataFrame:
    """One row: the total noise vector."""
    return shares.agg(F.array(*[F.sum(F.col("share")[j]) for j in range(dims)]).alias("noise"), F.count(F.lit(1)).alias("owners"))


def totals_of_shares(participants: DataFrame, n_shares: int, scale: float, dims: int, seed: int | None = None) -> DataFrame:
    """One row like ``laplace_from_shares`` of ``noise_shares``, the same draws; shares are added where they are drawn, so a task hands on one."""

    def draw(batches):
        total, owners = np.zeros(dims), 0
        for b in batches:
            for i in b.column(0).to_pylist():
                total += draw_noise_share(n_shares, scale, dims, np.random.default_rng(None if seed is None else [seed, i & (2**63 - 1)]))
                owners += 1
        yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.float64())), pa.array([owners])], ["share", "owners"])

    parts = participants.select(F.col("participant_id").cast("long")).mapInArrow(draw, "share array<double>, owners long")
    entries = parts.select("owners", F.posexplode("share").alias("dim", "x")).groupBy("dim").agg(F.sum("x").alias("x"), F.sum("owners").alias("owners"))
    return entries.agg(F.transform(F.array_sort(F.collect_list(F.struct("dim", "x"))), lambda e: e["x"]).alias("noise"), F.max("owners").alias("owners"))


def check_noise(shares: DataFrame, n_shares: int) -> DataFrame:
    """One row: shares summed, their owners, and whether each owner gave one share and as many as the noise was made for came."""
    r = shares.agg(F.count(F.lit(1)).alias("shares"), F.countDistinct("participant_id").alias("owners"))
    return r.select("shares", "owners", (F.col("shares") == F.col("owners")).alias("one_each"), (F.col("owners") >= n_shares).alias("enough"))


def noise_correction(ctr: float, n_shares: int, scale: float, dims: int, rng: np.random.Generator) -> np.ndarray:
    """What a device proposes to take off for the shares above n_shares: drawn at once, as their sum."""
    surplus = max(0, round(ctr) - n_shares)
    if not surplus:
        return np.zeros(dims)
    return rng.gamma(surplus / n_shares, scale, dims) - rng.gamma(surplus / n_shares, scale, dims)


def compensated_scale(scale: float, e_max: float) -> float:
    """Scale that keeps the guarantee when sums are off by a relative error of at most e_max."""
    return scale * (1 + e_max)


def compensate(noise: np.ndarray, e_max: float) -> np.ndarray:
    return noise * (1 + e_max / (1 - e_max))


def collusion_exposure(population: int, colluders: int, threshold: int) -> dict[str, float | bool]:
    """Share of the noise unknown to colluders, and whether they can open alone."""
    return {"unknown_noise": max(0.0, 1 - colluders / population), "can_open": colluders >= threshold}


def expected_variance(scale: float, surplus: float = 0.0, corrected: bool = False) -> float:
    """Of a total with ``surplus`` times the shares too many; the correction is an independent draw, so it adds."""
    return 2 * scale**2 * (1 + surplus * (2 if corrected else 1))


def delta_of_release(delta: float, releases: int) -> float:
    return math.pow(delta, releases)
