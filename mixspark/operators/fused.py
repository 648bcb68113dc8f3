"""Fused strategy: one scan an iteration. Memberships are never written; variances come from moments about the old means."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.numbers import literal
from ..params import Guards, MixtureParams
from ..sources.layouts import wide_to_packed
from .updates import Step, from_moments, null_dims


def member_matrix(y: np.ndarray, params: MixtureParams, guards: Guards) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Memberships (n x k), log-densities (n, NaN where the total vanishes) and distances (n x k) in NumPy."""
    with np.errstate(divide="ignore", invalid="ignore", over="ignore"):
        if params.covariance in ("tied", "diag"):
            r, active = params.guarded(guards)
            q = np.where(active, 1 / r, 0.0)
            if guards.missing == "marginal":
                there = ~np.isnan(y)
                d = np.stack([np.where(there, (y - params.means[j]) ** 2, 0.0) @ q[j] for j in range(params.k)], axis=1)
                return _shares(d, _observed_norm(there, params, guards) - d / 2 + np.log(params.weights), guards)
            d = np.stack([((y - params.means[j]) ** 2) @ q[j] for j in range(params.k)], axis=1)
        else:
            full = np.broadcast_to(params.variances, (params.k, params.p, params.p))
            d = np.stack([(np.linalg.solve(np.linalg.cholesky(full[j]), (y - params.means[j]).T) ** 2).sum(axis=0) for j in range(params.k)], axis=1)
        return _shares(d, np.log(params.weights) + params.log_norm(guards) - d / 2, guards)


def _observed_norm(there: np.ndarray, params: MixtureParams, guards: Guards) -> np.ndarray:
    """Log of the density at distance 0 over the dimensions that each point has (n x k)."""
    r, active = params.guarded(guards)
    count = there @ active.T if guards.nulls == "skip_rescale" else there.sum(axis=1)[:, None]
    return -0.5 * (count * np.log(2 * np.pi) + there @ np.where(active, np.log(r), 0.0).T)


def _shares(d: np.ndarray, logs: np.ndarray, guards: Guards) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Memberships, log-densities and distances from distances and weighted log-densities (n x k)."""
    with np.errstate(divide="ignore", invalid="ignore", over="ignore"):
        if guards.underflow == "logsumexp":
            top = logs.max(axis=1, keepdims=True)
            mass = np.exp(logs - top)
            return mass / mass.sum(axis=1, keepdims=True), (top[:, 0] + np.log(mass.sum(axis=1))), d
        g = np.exp(logs)
        total = g.sum(axis=1)
        x = g / total[:, None]
        gone = total == 0
        if gone.any() and guards.underflow == "invdist":
            dg = d[gone]
            zero = dg == 0
            inverse = 1 / dg
            x[gone] = np.where(zero.any(axis=1, keepdims=True), zero / np.maximum(zero.sum(axis=1, keepdims=True), 1), inverse / inverse.sum(axis=1, keepdims=True))
        return x, np.where(gone, np.nan, np.log(total)), d


def moments(y: np.ndarray, w: np.ndarray | None, params: MixtureParams, guards: Guards, frozen: np.ndarray | None = None, hard: bool = False) -> tuple:
    """s0, s1, s2 about the old means, llh, n_llh and n of some points with optional weights; frozen clusters get only s0."""
    x, log_density, d = member_matrix(y, params, guards)
    if hard:
        x = np.eye(params.k)[d.argmin(axis=1)]
    w = np.ones(len(y)) if w is None else w
    x = x * w[:, None]
    k, p, full = params.k, params.p, params.covariance in ("tied_full", "full")
    s1, s2 = np.zeros((k, p)), np.zeros((k, p, p) if full else (k, p))
    for j in range(k):
        if frozen is not None and frozen[j]:
            continue
        gap = y - params.means[j]
        if guards.missing == "marginal":  # what isn't there is expected at the cluster's mean, with its variance
            gone = np.isnan(y)
            gap = np.where(gone, 0.0, gap)
            s1[j], s2[j] = x[:, j] @ gap, x[:, j] @ (gap * gap) + (x[:, j] @ gone) * params.row_variances()[j]
            continue
        s1[j] = x[:, j] @ gap
        s2[j] = (gap * x[:, j, None]).T @ gap if full else x[:, j] @ (gap * gap)
    seen = ~np.isnan(log_density)
    return x.sum(axis=0), s1, s2, float((w * np.where(seen, log_density, 0)).sum()), float(w[seen].sum()), float(w.sum())


def _arrow(packed: DataFrame, params: MixtureParams, guards: Guards, frozen: np.ndarray | None, hard: bool) -> np.ndarray:
    """All sums as one vector, added up by position: each partition sends one vector, two levels of sums keep the last step small."""
    p = params.p

    def run(batches):
        total = None
        for b in batches:
            lists = b.column(0)
            y = np.asarray(lists.flatten().to_numpy(zero_copy_only=False), float).reshape(-1, p) if len(lists) else np.empty((0, p))
            s0, s1, s2, llh, n_llh, n = moments(y, None, params, guards, frozen, hard)
            flat = np.concatenate([s0, s1.ravel(), s2.ravel(), [llh, n_llh, n]])
            total = flat if total is None else total + flat
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([list(total)], pa.list_(pa.float64()))], names=["s"])

    parts = packed.select("f").mapInArrow(run, "s array<double>")
    spread = parts.select(F.spark_partition_id().alias("salt"), F.posexplode("s").alias("at", "value"))
    sums = spread.groupBy(F.col("salt") % 64, "at").agg(F.sum("value").alias("value")).groupBy("at").agg(F.sum("value").alias("value")).collect()
    out = np.zeros(len(sums))
    for r in sums:
        out[r["at"]] = r["value"]
    return out


def _array_sql(values) -> str:
    return f"array({', '.join(literal(x) for x in values)})"


def resp_sql(params: MixtureParams, guards: Guards) -> tuple[str, str, str]:
    """SQL for distances, log densities and memberships (arrays of k) from an array column f; built-in functions only."""
    r, active = params.guarded(guards)
    q = np.where(active, 1 / r, 0.0)
    per_cluster = [f"struct({_array_sql(params.means[j])} AS c, {_array_sql(q[j])} AS q)" for j in range(params.k)]
    d = f"transform(array({', '.join(per_cluster)}), t -> aggregate(zip_with(zip_with(f, t.c, (a, b) -> a - b), t.q, (g, s) -> g * g * s), CAST(0 AS DOUBLE), (a, b) -> a + b))"
    norm = params.log_norm(guards)
    with np.errstate(divide="ignore"):
        logs = np.log(params.weights) + norm
    a = f"array({', '.join(literal(x) for x in logs)})"
    total = "aggregate(g, CAST(0 AS DOUBLE), (a, b) -> a + b)"
    if guards.underflow == "logsumexp":
        g = f"zip_with(d, {a}, (u, b) -> b - u / 2)"
        x = "transform(g, t -> exp(t - array_max(g)) / aggregate(g, CAST(0 AS DOUBLE), (s, u) -> s + exp(u - array_max(g))))"
        return d, g, x
    g = f"zip_with(d, {a}, (u, b) -> exp(b - u / 2))"
    zeros = "aggregate(d, CAST(0 AS DOUBLE), (s, u) -> s + IF(u = 0, 1D, 0D))"
    inverse = "aggregate(d, CAST(0 AS DOUBLE), (s, u) -> s + 1 / u)"
    spare = f"CASE WHEN {zeros} > 0 THEN transform(d, u -> IF(u = 0, 1D / {zeros}, 0D)) ELSE transform(d, u -> (1 / u) / {inverse}) END"
    usual = f"transform(g, t -> t / {total})"
    x = usual if guards.underflow == "none" else f"CASE WHEN {total} > 0 THEN {usual} ELSE {spare} END"
    return d, g, x


def soft(packed: DataFrame, params: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, f, d, x (arrays) and log_density, in built-in functions."""
    d, g, x = resp_sql(params, guards)
    mass = "aggregate(g, CAST(0 AS DOUBLE), (a, b) -> a + b)"
    log_density = "array_max(g) + ln(aggregate(g, CAST(0 AS DOUBLE), (s, u) -> s + exp(u - array_max(g))))" if guards.underflow == "logsumexp" else f"CASE WHEN {mass} > 0 THEN ln({mass}) END"
    return packed.selectExpr("pid", "f", f"{d} AS d").selectExpr("*", f"{g} AS g").selectExpr("pid", "f", "d", f"{x} AS x", f"{log_density} AS log_density")


def _sql(packed: DataFrame, params: MixtureParams, guards: Guards) -> np.ndarray:
    k, p = params.k, params.p
    centers = f"array({', '.join(_array_sql(c) for c in params.means)})"
    rows = soft(packed, params, guards).selectExpr("f", "log_density", "posexplode(x) AS (j, xj)").selectExpr("j", "xj", "IF(j = 0, log_density, NULL) AS ll", f"zip_with(f, {centers}[j], (a, b) -> a - b) AS gap")
    sums = rows.groupBy("j").agg(
        F.sum("xj").alias("s0"), F.sum("ll").alias("llh"), F.count("ll").alias("n_llh"), F.count("*").alias("n"),
        *[F.expr(f"sum(xj * gap[{v}])").alias(f"a{v}") for v in range(p)], *[F.expr(f"sum(xj * gap[{v}] * gap[{v}])").alias(f"b{v}") for v in range(p)],
    ).collect()
    s0, s1, s2, tail = np.zeros(k), np.zeros((k, p)), np.zeros((k, p)), [0.0, 0, 0]
    for r in sums:
        j = r["j"]
        s0[j], s1[j], s2[j] = r["s0"], [r[f"a{v}"] for v in range(p)], [r[f"b{v}"] for v in range(p)]
        if j == 0:
            tail = [r["llh"] or 0.0, r["n_llh"], r["n"]]
    return np.concatenate([s0, s1.ravel(), s2.ravel(), tail])


class Fused:
    """The strategy protocol over packed points; engine: sql (built-in functions) or arrow (NumPy on Arrow batches).

    Full covariances, frozen clusters and hard assignment need the arrow engine.
    """

    def __init__(self, engine: str = "sql", hard: bool = False):
        self.engine, self.hard, self.name = engine, hard, f"fused_{engine}"
        self.frozen: np.ndarray | None = None  # clusters whose means no longer move: their second moments are reused
        self.spread: np.ndarray | None = None  # their variances about the means that they stay at

    def prepare(self, points: DataFrame) -> DataFrame:
        return points if dict(points.dtypes).get("f", "").startswith("array") else wide_to_packed(points)

    def estep(self, state: DataFrame, params: MixtureParams, guards: Guards) -> DataFrame:
        return soft(state, params, guards)

    def iteration(self, state: DataFrame, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        full = params.covariance in ("tied_full", "full")
        if self.engine == "sql":
            if full or self.hard or self.frozen is not None:
                raise ValueError("this variant needs the arrow engine")
            flat = _sql(state, params, guards)
        else:
            flat = _arrow(state, params, guards, self.frozen, self.hard)
        k, p = params.k, params.p
        s0, s1 = flat[:k], flat[k : k + k * p].reshape(k, p)
        s2 = flat[k + k * p : -3].reshape((k, p, p) if full else (k, p))
        llh, n_llh, n = flat[-3], int(flat[-2]), int(flat[-1])
        wide = lambda a: a.reshape((-1,) + (1,) * (s2.ndim - 1))
        if self.frozen is not None and self.spread is not None:
            s2 = np.where(wide(self.frozen), self.spread * wide(s0), s2)
        if self.engine == "arrow" and not self.hard:
            d = s1 / np.where(s0 > 0, s0, 1.0)[:, None]
            self.spread = s2 / wide(np.where(s0 > 0, s0, 1.0)) - (d[:, :, None] * d[:, None, :] if full else d * d)
        new = from_moments(params, s0, s1, s2, n, guards, fixed)
        return Step(new, float(llh) if n_llh else None, n, n_llh, n - n_llh, null_dims(params), int((s0 <= 0).sum()))

    def release(self, state: DataFrame) -> None:
        pass
