"""Starting parameters: random about the overall mean, given, from a sample, the best of several, or a deterministic grid."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .params import Guards, MixtureParams

#: Rows above which a start is fitted on 5 % of the points instead of 10 %, and the most rows of such a sample.
LARGE, MOST_SAMPLE = 1_000_000, 10_000_000


def statistics(points: DataFrame) -> dict[str, np.ndarray]:
    """n, min, max, mean and population variance of every feature of wide or packed points, in one scan."""
    names = [c for c in points.columns if c != "pid"]
    if dict(points.dtypes)[names[0]].startswith("array"):
        p = points.select(F.size(names[0])).first()
        cols = [F.get(names[0], F.lit(v)) for v in range(p[0] if p else 0)]
    else:
        cols = [F.col(c) for c in names]
    row = points.agg(F.count("*").alias("n"), *[f(c).alias(f"{name}{v}") for v, c in enumerate(cols) for name, f in (("a", F.min), ("b", F.max), ("m", F.avg), ("r", F.var_pop))]).first()
    pick = lambda name: np.array([row[f"{name}{v}"] if row[f"{name}{v}"] is not None else 0.0 for v in range(len(cols))], float)
    return {"n": row["n"], "min": pick("a"), "max": pick("b"), "mean": pick("m"), "var": pick("r")}


def grid(points: DataFrame, k: int, covariance: str = "tied", stats: dict | None = None) -> MixtureParams:
    """Means evenly along the diagonal of the box of the points, variances of all points, equal weights."""
    s = stats or statistics(points)
    means = np.array([s["min"] + (j + 0.5) / k * (s["max"] - s["min"]) for j in range(k)])
    return _spread(MixtureParams(means, s["var"], np.full(k, 1 / k), n=s["n"]), covariance)


def _spread(params: MixtureParams, covariance: str) -> MixtureParams:
    r = params.variances
    shaped = {"tied": r, "diag": np.tile(r, (params.k, 1)), "tied_full": np.diag(r), "full": np.tile(np.diag(r), (params.k, 1, 1))}[covariance]
    return replace(params, variances=shaped, covariance=covariance)


def random_mean(points: DataFrame, k: int, seed: int = 1, unit_variance: bool = True, stats: dict | None = None) -> MixtureParams:
    """Means are the overall mean times a uniform number for each coordinate; variances 1 (or those of all points), equal weights."""
    s = stats or statistics(points)
    u = np.random.default_rng(seed).random((k, len(s["mean"])))
    return MixtureParams(s["mean"] * u, np.ones(len(s["mean"])) if unit_variance else s["var"], np.full(k, 1 / k), n=s["n"])


def given(means, variances, weights, covariance: str = "tied") -> MixtureParams:
    w = np.asarray(weights, float)
    return MixtureParams(np.asarray(means, float), np.asarray(variances, float), w / w.sum(), covariance)


def hash_sample(points: DataFrame, fraction: float, salt: int = 0) -> DataFrame:
    """The points whose id hash falls under the fraction: the same rows in every run and layout."""
    return points.filter(F.pmod(F.xxhash64(F.lit(salt), "pid"), F.lit(1_000_000)) < int(round(fraction * 1_000_000)))


#: Points at the driver from which starting means are drawn, for each cluster.
CANDIDATES = 100


def _random_points(points: DataFrame, k: int, seed: int, variances: np.ndarray) -> MixtureParams:
    """Means drawn from a bounded number of points, each with a chance by its squared distance (in deviations) to those drawn before."""
    names = [c for c in points.columns if c != "pid"]
    rows = points.orderBy(F.xxhash64(F.lit(seed), "pid"), "pid").limit(CANDIDATES * k).collect()
    y = np.array([r[names[0]] if isinstance(r[names[0]], list) else [r[c] for c in names] for r in rows], float)
    if len(y) < k:
        raise ValueError("fewer points than clusters")
    z, rng = y / np.sqrt(np.where(variances > 0, variances, 1.0)), np.random.default_rng(seed)
    drawn = [int(rng.integers(len(y)))]
    for _ in range(k - 1):
        d = ((z[:, None] - z[drawn][None]) ** 2).sum(axis=2).min(axis=1)
        drawn.append(int(rng.choice(len(y), p=d / d.sum())) if d.sum() > 0 else int(rng.integers(len(y))))
    return MixtureParams(y[drawn], variances, np.full(k, 1 / k))


def from_sample(points: DataFrame, k: int, fraction: float | None = None, seed: int = 1, *, starts: int = 1, iterations: int = 5, guards: Guards = Guards()) -> MixtureParams:
    """Parameters of a fit on a sample; with several starts, of the one with the highest likelihood."""
    from .driver import StopRule, fit

    s = statistics(points)
    if fraction is None:
        fraction = 0.05 if s["n"] > LARGE else 0.10
    fraction = min(1.0, max(min(fraction, MOST_SAMPLE / max(1, s["n"])), min(1.0, 20 * k / max(1, s["n"]))))
    sample = hash_sample(points, fraction, seed).persist()
    best, best_llh = None, -np.inf
    for i in range(starts):
        start = _random_points(sample, k, seed + i, np.where(s["var"] > 0, s["var"], 0.0))
        result = fit(sample, k, init=start, strategy="fused_arrow", stop=StopRule(tol=1e-3, max_iter=iterations), guards=guards, validate=False)
        llh = result.llh if result.llh is not None else -np.inf
        if best is None or llh > best_llh:
            best, best_llh = result.params, llh
    sample.unpersist()
    return replace(best, iteration=0)


def best_of(points: DataFrame, k: int, starts: int = 4, fraction: float = 0.1, seed: int = 1) -> MixtureParams:
    return from_sample(points, k, fraction, seed, starts=starts)
