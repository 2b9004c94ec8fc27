"""Plain and privately perturbed k-means.

Each iteration is one scan, however many runs (strategies, repetitions, churn) go side by side: series are assigned to the public
centroids of every run and summed where they lie; at most k rows per task and run are shuffled and at most k rows a run come back.  The loop
starts each scan from the stored table, so plans don't grow.  Exact totals exist inside this trusted process only; what leaves an
iteration is noisy: all k (n + 1) values get noise, those of clusters that no series joined too, so whether a cluster is empty shows
only through its noisy count.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Protocol

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.core import noise
from private_series.core.assign import total_many
from private_series.core.budget import PrivacyLedger, budget
from private_series.core.families import Families
from private_series.core.inertia import inter_inertia, post_inertia, pre_inertia
from private_series.params import ClusterParams, PrivacyParams
from private_series.prng import secure_rng, u01

TRACE = "run string, iteration int, n_centroids int, pre_inertia double, post_inertia double, eps double"


@dataclass
class RunResult:
    ids: list[int]
    centroids: np.ndarray
    trace: list[tuple] = field(default_factory=list)
    ledger: PrivacyLedger | None = None
    converged: bool = False

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, TRACE)


class IterativeReleaser(Protocol):
    """Seam for other iterative algorithms: a local step, totals that may be released noisily, an update."""

    def local_step(self, data: DataFrame, state) -> DataFrame: ...

    def totals(self, stepped: DataFrame) -> DataFrame: ...

    def update(self, totals, state): ...


def init_centroids(series: DataFrame, k: int, how: str = "sample", seed: int = 42, n: int | None = None, d_min: float = 0.0, d_max: float = 1.0) -> np.ndarray:
    """sample: k series in the order of a seeded hash (not private); generated: uniform in the range."""
    if how == "generated":
        return np.random.default_rng(seed).uniform(d_min, d_max, (k, n))
    rows = series.select("values", F.md5(F.concat(F.lit(f"{seed}:"), F.col("series_id").cast("string"))).alias("h")).orderBy("h").limit(k).collect()
    return np.array([r["values"] for r in sorted(rows, key=lambda r: r["h"])], float)


def smooth(v: np.ndarray, w: int | None) -> np.ndarray:
    """Circular centred moving mean of rows over w + 1 entries."""
    if not w:
        return v
    if w % 2:
        raise ValueError("w is even")
    return np.mean([np.roll(v, o, axis=-1) for o in range(-(w // 2), w // 2 + 1)], axis=0)


def distance(a_ids, a, b_ids, b, metric: str = "max") -> float:
    """Between the centroids of two sets that have the same id."""
    common = sorted(set(a_ids) & set(b_ids))
    if not common:
        return math.inf
    d = [float(np.linalg.norm(a[list(a_ids).index(i)] - b[list(b_ids).index(i)])) for i in common]
    return max(d) if metric == "max" else sum(d) / len(d)


def has_converged(old: DataFrame, new: DataFrame, theta: float, metric: str = "max") -> DataFrame:
    """One row (moved, converged) for two tables of centroids (cluster_id, centroid): the distance between those of one id."""
    a, b = old.select("cluster_id", F.col("centroid").alias("a")), new.select("cluster_id", F.col("centroid").alias("b"))
    d = F.sqrt(F.aggregate(F.zip_with("a", "b", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))
    moved = a.join(b, "cluster_id").agg((F.max if metric == "max" else F.avg)(d).alias("moved"))
    return moved.select("moved", F.coalesce(F.col("moved") <= theta, F.lit(False)).alias("converged"))


def totals_of(series: DataFrame | Families, sets: list[tuple[list[int], np.ndarray]], absent: list[tuple[str, float] | None] | None = None) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(sums, counts, squares) of every centroid of each set, in the order of its ids, from one scan; zeros where no series came."""
    n, found = sets[0][1].shape[1], {}
    for r in series.total_many(sets, absent) if isinstance(series, Families) else total_many(series, sets, absent).collect():  # at most k rows a set
        found[r["run"], r["cluster_id"]] = (r["sum"], r["cnt"], r["sumsq"])
    nothing = ([0.0] * n, 0.0, 0.0)
    return [tuple(np.array(x, float) for x in zip(*(found.get((k, i), nothing) for i in ids), strict=True)) for k, (ids, _) in enumerate(sets)]


@dataclass
class Run:
    """One run of k-means.  privacy None: plain.  draw(iteration, ids, sums, counts, scales) replaces the secure noise (tests).

    spent: budget that a release before the run has taken (``center``, a noisy centre of all series, for a stop by quality).
    lost: "nonpositive_count", or "out_of_range" also for noisy means farther from the range than its width.
    """

    cluster: ClusterParams
    privacy: PrivacyParams | None = None
    init: np.ndarray | None = None
    churn: float = 0.0
    label: str = ""
    draw: Callable | None = None
    ordered: bool = True
    lost: str = "nonpositive_count"
    center: np.ndarray | None = None
    spent: float = 0.0


class _Going:
    """State of a run between scans."""

    def __init__(self, run: Run, init: np.ndarray):
        self.run, p = run, run.privacy
        if p and p.smoothing and not run.ordered:
            raise ValueError("smoothing needs an order of the entries")
        self.ids, self.c = list(range(len(init))), np.asarray(init, float)
        self.out = RunResult(self.ids, self.c, ledger=PrivacyLedger(p.epsilon) if p else None)
        if p and run.spent:
            self.out.ledger.charge(0, run.spent, "centre", p.delta)
        self.rng, self.quality, self.over = secure_rng(), -math.inf, False

    def eps(self, i: int) -> float:
        p = self.run.privacy
        return budget(p.strategy, i, p.epsilon - self.run.spent, self.run.cluster.max_iterations, p.floor, p.cap) if p else math.inf

    def step(self, i: int, sums: np.ndarray, counts: np.ndarray, squares: np.ndarray) -> None:
        run, p, n = self.run, self.run.privacy, self.c.shape[1]
        eps, used = self.eps(i), counts > 0
        if p:
            self.out.ledger.charge(i, eps, p.strategy, p.delta)
            b = noise.scales(n, p, eps)
            noisy, sizes = run.draw(i, self.ids, sums, counts, b) if run.draw else noise.perturb_totals(sums, counts, b, self.rng)
        else:
            noisy, sizes = sums, counts
        kept = sizes > 0
        means = np.where(kept[:, None], noisy / np.where(kept, sizes, 1.0)[:, None], 0.0)
        if p:
            means = smooth(means, p.smoothing)
            if run.lost == "out_of_range":
                span = p.d_max - p.d_min
                kept &= ((means >= p.d_min - span) & (means <= p.d_max + span)).all(1)
        # measures of the experiment, not released: over the clusters that series joined
        measured = kept & used
        pre = pre_inertia(sums[used], counts[used], squares[used])
        post = post_inertia(sums[used], counts[used], squares[used], means[used], kept[used]) if measured.any() else float("nan")
        self.out.trace.append((run.label, i, int(used.sum()), pre, post, eps if p else None))
        if not kept.any():  # the set before stays
            self.over = True
            return
        ids, c = [f for f, k in zip(self.ids, kept, strict=True) if k], means[kept]
        moved = distance(self.ids, self.c, ids, c, run.cluster.metric)
        self.ids, self.c = self.out.ids, self.out.centroids = ids, c
        if moved <= run.cluster.theta:
            self.out.converged = self.over = True
        elif run.center is not None:
            now = inter_inertia(c, sizes[kept], run.center)
            self.over, self.quality = now < self.quality, now


def run_together(series: DataFrame | Families, runs: list[Run]) -> list[RunResult]:
    """All runs side by side, one scan of series for each iteration."""
    inits: dict[tuple, np.ndarray] = {}
    for r in runs:
        if r.init is None and (r.cluster.k, r.cluster.seed) not in inits:
            if isinstance(series, Families):
                seeds = sorted({x.cluster.seed for x in runs if x.init is None and x.cluster.k == r.cluster.k})
                inits |= {(r.cluster.k, s): c for s, c in series.firsts(r.cluster.k, seeds).items()}
            else:
                inits[r.cluster.k, r.cluster.seed] = init_centroids(series, r.cluster.k, seed=r.cluster.seed)
    going = [_Going(r, inits[r.cluster.k, r.cluster.seed] if r.init is None else r.init) for r in runs]
    for i in range(1, max(r.cluster.max_iterations for r in runs) + 1):
        live = [g for g in going if not g.over and i <= g.run.cluster.max_iterations and g.eps(i) > 0]
        if not live:
            break
        seeds = sorted({g.run.cluster.seed for g in live if g.run.churn > 0})
        known = isinstance(series, Families)  # which draws the uniforms itself
        seen = series.withColumns({f"away_{s}": u01(F.lit(f"{s}:{i}"), F.col("series_id")) for s in seeds}) if seeds and not known else series
        away = [(f"{g.run.cluster.seed}:{i}" if known else f"away_{g.run.cluster.seed}", g.run.churn) if g.run.churn > 0 else None for g in live]
        totals = totals_of(seen, [(g.ids, g.c) for g in live], away)
        for g, (sums, counts, squares) in zip(live, totals, strict=True):
            if counts.any():
                g.step(i, sums, counts, squares)
            else:
                g.over = True
    return [g.out for g in going]


def perturbed_kmeans(
    series: DataFrame,
    cluster: ClusterParams,
    privacy: PrivacyParams | None = None,
    init: np.ndarray | None = None,
    churn: float = 0.0,
    label: str = "",
    draw: Callable | None = None,
    ordered: bool = True,
    lost: str = "nonpositive_count",
    center: np.ndarray | None = None,
    spent: float = 0.0,
) -> RunResult:
    """One run; see ``Run``.  A plain run loses clusters that no series joins; a private one those whose noisy count isn't positive."""
    return run_together(series, [Run(cluster, privacy, init, churn, label, draw, ordered, lost, center, spent)])[0]


def lloyd(series: DataFrame, cluster: ClusterParams, init: np.ndarray | None = None, label: str = "plain", churn: float = 0.0) -> RunResult:
    """Baseline without noise: lower bound of the inertia."""
    return perturbed_kmeans(series, cluster, None, init, churn, label)


def noisy_global_center(series: DataFrame, n: int, p: PrivacyParams, eps: float, rng: np.random.Generator | None = None) -> np.ndarray:
    """Centre of all series from one noisy release that costs eps: pass it to the run as ``center``, and eps as ``spent``."""
    sums, counts, _ = totals_of(series, [([0], np.zeros((1, n)))])[0]
    noisy, count = noise.perturb_totals(sums, counts, noise.scales(n, p, eps), rng or secure_rng())
    return noisy[0] / max(count[0], 1.0)
