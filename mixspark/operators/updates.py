"""From summed statistics to the next parameters: what all strategies share at the driver."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np

from ..params import Guards, MixtureParams


@dataclass(frozen=True)
class Step:
    """Outcome of one iteration. llh scores the parameters that entered it, over the n_llh points whose density didn't vanish."""

    params: MixtureParams
    llh: float | None
    n: int
    n_llh: int
    n_underflow: int
    n_null_dims: int
    n_empty: int


def new_means(s0: np.ndarray, sums: np.ndarray, params: MixtureParams, guards: Guards) -> np.ndarray:
    """Weighted means; clusters without weight by the guard."""
    filled = s0 > 0
    safe = np.where(filled, s0, 1.0)[:, None]
    means = np.where(filled[:, None], sums / safe, params.means)
    if guards.empty == "reseed" and not filled.all() and filled.any():
        overall, spread = sums[filled].sum(axis=0) / s0[filled].sum(), np.sqrt(np.maximum(params.row_variances().mean(axis=0), 0)) if params.covariance in ("tied", "diag") else 1.0
        for i, j in enumerate(np.flatnonzero(~filled)):
            means[j] = overall + spread * (1 if i % 2 else -1) * (i // 2 + 1) / 2
    return means


def new_variances(scatter: np.ndarray, s0: np.ndarray, n: float, params: MixtureParams) -> np.ndarray:
    """Pooled or own variances from scatter about the new means: k x p for diagonal covariances, k x p x p for full ones."""
    if params.covariance in ("tied", "diag"):
        scatter = np.maximum(scatter, 0.0)
    if params.covariance in ("tied", "tied_full"):
        return scatter.sum(axis=0) / n
    filled = s0 > 0
    shape = (-1,) + (1,) * (scatter.ndim - 1)
    return np.where(filled.reshape(shape), scatter / np.where(filled, s0, 1.0).reshape(shape), params.variances)


def finish(params: MixtureParams, means, variances, s0, n, guards: Guards) -> MixtureParams:
    weights = s0 / max(float(s0.sum()), 1e-300)
    keep = s0 > 0
    if guards.empty == "drop" and not keep.all() and keep.any():
        means, weights = means[keep], weights[keep]
        variances = variances[keep] if params.covariance in ("diag", "full") else variances
    return replace(params, means=means, variances=variances, weights=weights, n=int(n), iteration=params.iteration + 1)


def from_moments(params: MixtureParams, s0: np.ndarray, s1: np.ndarray, s2: np.ndarray, n: int, guards: Guards, fixed: tuple[str, ...] = ()) -> MixtureParams:
    """Next parameters from one pass: s1 and s2 are moments about the old means, so no second pass over the points is needed.

    s2 is k x p (diagonal) or k x p x p. With d = s1 / s0 the new mean is the old one plus d and the scatter about it s2 - s0 d d'.
    """
    safe = np.where(s0 > 0, s0, 1.0)
    d = s1 / safe[:, None]
    means = new_means(s0, s0[:, None] * params.means + s1, params, guards) if guards.empty == "reseed" else np.where(s0[:, None] > 0, params.means + d, params.means)
    scatter = s2 - safe[:, None] * d * d if s2.ndim == 2 else s2 - safe[:, None, None] * d[:, :, None] * d[:, None, :]
    out = finish(params, means, new_variances(scatter, s0, n, params), s0, n, guards)
    return keep_fixed(out, params, fixed)


def keep_fixed(new: MixtureParams, old: MixtureParams, fixed: tuple[str, ...]) -> MixtureParams:
    return replace(new, **{f: getattr(old, f) for f in fixed}) if fixed else new


def null_dims(params: MixtureParams) -> int:
    return int((params.row_variances() <= 0).any(axis=0).sum()) if params.covariance in ("tied", "diag") else 0
