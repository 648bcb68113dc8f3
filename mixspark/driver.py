"""The outer loop: iterate until the log-likelihood settles. Only k rows of sums come back to the driver each time."""

from __future__ import annotations

import time
import warnings
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame

from . import init as starts
from .operators.fused import Fused
from .operators.hybrid import Hybrid
from .operators.tall import Tall
from .operators.updates import Step
from .operators.wide import Wide
from .params import Guards, MixtureParams
from .plans.cost import LIMITS
from .sources.layouts import numbered, packed_to_wide, validate_points

STRATEGIES = {
    "wide": Wide,
    "wide_per_cluster": lambda: Wide(mode="per_cluster"),
    "wide_cross": lambda: Wide(bind="cross"),
    "tall": Tall,
    "tall_join": lambda: Tall("join"),
    "hybrid": Hybrid,
    "hybrid_sequential": lambda: Hybrid("sequential"),
    "hybrid_parallel": lambda: Hybrid("parallel"),
    "fused_sql": Fused,
    "fused_arrow": lambda: Fused("arrow"),
}
TRACE = "iter int, llh_before double, n_llh long, n_underflow long, n_null_dims int, n_empty int, seconds double"


@dataclass(frozen=True)
class StopRule:
    """Stop when the log-likelihood changes by no more than tol (relative: times its size), or after max_iter iterations."""

    tol: float = 1e-3
    max_iter: int = 10
    relative: bool = False

    def met(self, before: float | None, now: float | None) -> bool:
        if before is None or now is None:
            return False
        return abs(now - before) <= self.tol * (max(1.0, abs(before)) if self.relative else 1.0)


@dataclass(frozen=True)
class FitResult:
    params: MixtureParams
    steps: tuple[tuple, ...]
    converged: bool
    reason: str  # tol, max_iter or llh_undefined
    strategy: str

    @property
    def llh(self) -> float | None:
        """Of the parameters that entered the last iteration; None if every point's density vanished."""
        return self.steps[-1][1] if self.steps else None

    def trace(self, spark) -> DataFrame:
        return spark.createDataFrame(list(self.steps), TRACE)


def one_iteration(points: DataFrame, params: MixtureParams, strategy: str = "hybrid", guards: Guards = Guards(), fixed: tuple[str, ...] = ()) -> Step:
    s = STRATEGIES[strategy]()
    state = s.prepare(points)
    try:
        return s.iteration(state, params, guards, fixed)
    finally:
        s.release(state)


def fit(
    points: DataFrame, k: int, *, strategy: str = "fused_arrow", init: str | MixtureParams = "grid", stop: StopRule = StopRule(), guards: Guards = Guards(), covariance: str = "tied",
    fixed: tuple[str, ...] = (), seed: int = 1, freeze_tol: float | None = None, validate: bool = True, hard: bool = False, checkpoint: str | None = None, run_id: str = "run",
) -> FitResult:
    """Fit a mixture to wide points (pid and double features) or packed points (pid, f).

    fixed names parameters that stay ("weights", "variances"). freeze_tol stops updating clusters whose mean moved by less than
    that share of the deviations (fused_arrow). validate rejects points with null or non-finite features (of missing ones only if
    guards.missing says so) and ids that repeat, these on a sample of ids; it takes one scan. checkpoint is a folder in any shared store to which each iteration's model is
    appended; a fit with the same run_id goes on from the latest one.
    """
    packed = dict(points.dtypes).get("f", "").startswith("array")
    if covariance in ("tied_full", "full") and strategy != "fused_arrow":
        raise ValueError("full covariances need the fused_arrow strategy")
    if guards.missing == "marginal" and (strategy != "fused_arrow" or covariance not in ("tied", "diag")):
        raise ValueError("marginal densities need the fused_arrow strategy and diagonal covariances")
    if freeze_tol is not None and strategy != "fused_arrow":
        raise ValueError("freezing needs the fused_arrow strategy")
    names = ()
    if not packed:
        names = tuple(c for c in points.columns if c != "pid")
        points = numbered(points)
    if validate:
        validate_points(points, missing=guards.missing == "marginal")
    params = init
    if checkpoint:
        try:
            params = MixtureParams.load(points.sparkSession, checkpoint, run_id) or init
        except Exception as e:  # no model table yet
            if "PATH_NOT_FOUND" not in str(e) and "UNABLE_TO_INFER_SCHEMA" not in str(e):
                raise
    if isinstance(params, str):
        stats = starts.statistics(points)
        if k < 1 or stats["n"] < k:
            raise ValueError(f"{k} clusters need at least as many points; there are {stats['n']}")
        make = {"grid": lambda: starts.grid(points, k, covariance, stats), "random": lambda: starts.random_mean(points, k, seed, stats=stats), "sample": lambda: starts.from_sample(points, k, seed=seed), "best_of": lambda: starts.best_of(points, k, seed=seed)}
        params = make[params]()
        if params.covariance != covariance:
            params = starts._spread(params, covariance)
        for message in LIMITS.warnings(stats["n"], params.p, k, stop.max_iter):
            warnings.warn(message, stacklevel=2)
    if names:
        params = replace(params, names=names)
    if packed and not strategy.startswith("fused"):
        points = packed_to_wide(points, params.p)
    s = Fused("arrow", hard=True) if hard else STRATEGIES[strategy]()
    state, steps, before, reason = s.prepare(points), [], None, "max_iter"
    try:
        while params.iteration < stop.max_iter:
            t = time.time()
            step = s.iteration(state, params, guards, fixed)
            steps.append((params.iteration + 1, step.llh, step.n_llh, step.n_underflow, step.n_null_dims, step.n_empty, time.time() - t))
            old, params = params, step.params
            if freeze_tol is not None and params.k == old.k:
                scale = np.sqrt(np.maximum(old.row_variances(), 1e-300)) if covariance in ("tied", "diag") else 1.0
                s.frozen = (np.abs(params.means - old.means) / scale).max(axis=1) < freeze_tol
            if checkpoint:
                params.save(points.sparkSession, checkpoint, run_id)
            if stop.met(before, step.llh):
                reason = "tol"
                break
            before = step.llh
        if steps and steps[-1][1] is None:
            reason = "llh_undefined"
    finally:
        s.release(state)
    return FitResult(params, tuple(steps), reason == "tol", reason, s.name)


def kmeans(points: DataFrame, k: int, *, assign: str = "hard", init: str | MixtureParams = "grid", stop: StopRule = StopRule(max_iter=20), strategy: str = "fused_arrow") -> FitResult:
    """K-means as the mixture with equal weights and unit variances held fixed: soft memberships, or the nearest mean (hard)."""
    if isinstance(init, str):
        packed = dict(points.dtypes).get("f", "").startswith("array")
        base = points if packed else numbered(points)
        init = starts.grid(base, k) if init == "grid" else starts.from_sample(base, k)
    init = replace(init, variances=np.ones(init.p), weights=np.full(init.k, 1 / init.k), covariance="tied")
    return fit(points, k, init=init, strategy=strategy, stop=stop, fixed=("weights", "variances"), hard=assign == "hard")
