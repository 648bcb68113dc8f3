"""Quality measures of fits and partitions."""

from __future__ import annotations

import math
from itertools import permutations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import Guards, MixtureParams


def loglik(scored: DataFrame) -> tuple[float | None, int, int]:
    """Sum of log_density, points that have one, and points whose density vanished."""
    r = scored.agg(F.sum("log_density"), F.count("log_density"), F.count("*")).first()
    return r[0], r[1], r[2] - r[1]


def trace_is_monotone(steps, atol: float = 1e-6) -> bool:
    """Whether the likelihood never falls between iterations that had no vanishing density and the same null dimensions."""
    for a, b in zip(steps, steps[1:], strict=False):
        comparable = a[1] is not None and b[1] is not None and a[3] == b[3] == 0 and a[4] == b[4] == 0
        if comparable and b[1] < a[1] - atol * max(1.0, abs(a[1])):
            return False
    return True


def contingency(a: DataFrame, b: DataFrame, a_col: str, b_col: str) -> DataFrame:
    """a, b, n: how often labels meet, over the ids in both."""
    return a.select("pid", F.col(a_col).alias("a")).join(b.select("pid", F.col(b_col).alias("b")), "pid").groupBy("a", "b").agg(F.count("*").alias("n"))


def partition_scores(table: DataFrame) -> dict[str, float]:
    """ari, purity and nmi from a contingency table (as small as the number of label pairs)."""
    rows = table.collect()
    n = sum(r["n"] for r in rows)
    by_a: dict = {}
    by_b: dict = {}
    best: dict = {}
    for r in rows:
        by_a[r["a"]] = by_a.get(r["a"], 0) + r["n"]
        by_b[r["b"]] = by_b.get(r["b"], 0) + r["n"]
        best[r["a"]] = max(best.get(r["a"], 0), r["n"])
    two = lambda c: c * (c - 1) / 2
    index, sa, sb = sum(two(r["n"]) for r in rows), sum(map(two, by_a.values())), sum(map(two, by_b.values()))
    expected = sa * sb / two(n) if n > 1 else 0.0
    top = (sa + sb) / 2
    mutual = sum(r["n"] / n * math.log(r["n"] * n / (by_a[r["a"]] * by_b[r["b"]])) for r in rows) if n else 0.0
    ha, hb = (-sum(c / n * math.log(c / n) for c in d.values()) for d in (by_a, by_b))
    return {"ari": (index - expected) / (top - expected) if top != expected else 1.0, "purity": sum(best.values()) / n if n else 0.0, "nmi": mutual / math.sqrt(ha * hb) if ha > 0 and hb > 0 else 1.0}


def recovery(model: MixtureParams, means: np.ndarray, weights: np.ndarray | None = None) -> dict[str, float]:
    """Mean distance of true means to the fitted ones they are matched with, and the mean weight error."""
    d = np.linalg.norm(means[:, None, :] - model.means[None], axis=2)
    if len(means) <= 7 and len(means) <= model.k:
        match = min(permutations(range(model.k), len(means)), key=lambda o: sum(d[i, j] for i, j in enumerate(o)))
    else:
        match, free = [], set(range(model.k))
        for i in range(len(means)):
            j = min(free or range(model.k), key=lambda j: d[i, j])
            match.append(j)
            free.discard(j)
    out = {"mean_error": float(np.mean([d[i, j] for i, j in enumerate(match)]))}
    if weights is not None:
        out["weight_error"] = float(np.mean([abs(weights[i] - model.weights[j]) for i, j in enumerate(match)]))
    return out


def n_parameters(k: int, p: int, covariance: str = "tied") -> int:
    return k - 1 + k * p + {"tied": p, "diag": k * p, "tied_full": p * (p + 1) // 2, "full": k * p * (p + 1) // 2}[covariance]


def bic(llh: float, k: int, p: int, n: int, covariance: str = "tied") -> float:
    return -2 * llh + n_parameters(k, p, covariance) * math.log(n)


def aic(llh: float, k: int, p: int, covariance: str = "tied") -> float:
    return -2 * llh + 2 * n_parameters(k, p, covariance)


def shape(points: DataFrame, by: str | None = None) -> DataFrame:
    """Skewness and excess kurtosis of every feature (of each cluster): large values warn that normal components fit badly."""
    names = [c for c in points.columns if c not in ("pid", by)]
    long = points.select(*([by] if by else []), F.explode(F.array(*[F.struct(F.lit(c).alias("name"), F.col(c).cast("double").alias("val")) for c in names])).alias("s"))
    return long.groupBy(*([by] if by else []), F.col("s.name").alias("name")).agg(F.skewness("s.val").alias("skewness"), F.kurtosis("s.val").alias("kurtosis"))


def sample_error(points: DataFrame, model: MixtureParams, fractions=(0.01, 0.04, 0.16), seeds: int = 3) -> list[tuple[float, float]]:
    """Mean distance of one iteration's means on samples to those on all points: it falls as one over the root of the size."""
    from ..driver import one_iteration
    from ..init import hash_sample

    full = one_iteration(points, model, "fused_arrow", Guards()).params.means
    out = []
    for f in fractions:
        gaps = [np.linalg.norm(one_iteration(hash_sample(points, f, s), model, "fused_arrow", Guards()).params.means - full, axis=1).mean() for s in range(seeds)]
        out.append((f, float(np.mean(gaps))))
    return out
