"""Mixture parameters: k means, variances (shared diagonal, per-cluster diagonal, shared or per-cluster full) and weights.

They are small (k * p + p + k doubles) and live at the driver; plans get them as literals or as broadcast tables.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

COVARIANCES = ("tied", "diag", "tied_full", "full")
NULLS = ("skip", "unit", "skip_rescale", "floor")
UNDERFLOW = ("invdist", "logsumexp", "none")
EMPTY = ("keep", "reseed", "drop")
MISSING = ("reject", "marginal")


@dataclass(frozen=True)
class Guards:
    """What happens where numbers vanish.

    underflow: memberships of a point whose total density is 0 (inverse distance, log-sum-exp evaluation, or undefined).
    nulls: dimensions of zero variance (left out; set to 1; left out with the normaliser's exponent lowered; floored at the share
    `floor` of the variance of all points, or at `floor` itself where that is 0).
    empty: clusters without weight (keep their mean, get the overall mean, or go).
    missing: points with null or NaN features (an error; or these dimensions are integrated out of the point's density and stand
    for what the cluster expects of them, in the fused_arrow strategy with diagonal covariances).
    """

    underflow: str = "invdist"
    nulls: str = "skip"
    empty: str = "keep"
    floor: float = 1e-6
    missing: str = "reject"

    def __post_init__(self):
        if self.underflow not in UNDERFLOW or self.nulls not in NULLS or self.empty not in EMPTY or self.missing not in MISSING:
            raise ValueError(f"unknown guard: {self}")


@dataclass(frozen=True)
class MixtureParams:
    means: np.ndarray  # k x p
    variances: np.ndarray  # p, k x p, p x p or k x p x p by covariance
    weights: np.ndarray  # k
    covariance: str = "tied"
    n: int = 0
    iteration: int = 0
    names: tuple[str, ...] = field(default=())

    def __post_init__(self):
        if self.covariance not in COVARIANCES:
            raise ValueError(f"unknown covariance {self.covariance}")
        for name in ("means", "variances", "weights"):
            object.__setattr__(self, name, np.asarray(getattr(self, name), float))
        if not self.names:
            object.__setattr__(self, "names", tuple(f"f{v + 1}" for v in range(self.p)))

    @property
    def k(self) -> int:
        return self.means.shape[0]

    @property
    def p(self) -> int:
        return self.means.shape[1]

    def row_variances(self) -> np.ndarray:
        """k x p, whatever the (diagonal) covariance."""
        return np.broadcast_to(self.variances, (self.k, self.p)) if self.covariance == "tied" else self.variances

    def total_variances(self) -> np.ndarray:
        """Variance of all points in each dimension: within clusters and between their means."""
        w = self.weights / max(float(self.weights.sum()), 1e-300)
        return w @ (self.row_variances() + (self.means - w @ self.means) ** 2)

    def guarded(self, guards: Guards) -> tuple[np.ndarray, np.ndarray]:
        """Variances with null dimensions replaced, k x p, and which dimensions count, k x p."""
        r = np.array(self.row_variances())
        null = r <= 0
        if guards.nulls == "unit":
            return np.where(null, 1.0, r), np.ones_like(null)
        if guards.nulls == "floor":
            total = self.total_variances()
            return np.maximum(r, guards.floor * np.where(total > 0, total, 1.0)), np.ones_like(null)
        return np.where(null, 1.0, r), ~null

    def active_dims(self, guards: Guards = Guards()) -> list[list[int]]:
        return [list(np.flatnonzero(row)) for row in self.guarded(guards)[1]]

    def log_det(self, guards: Guards = Guards()) -> np.ndarray:
        """Log-determinant of each cluster's covariance over the dimensions that count; never a product of variances."""
        if self.covariance in ("tied_full", "full"):
            full = np.broadcast_to(self.variances, (self.k, self.p, self.p))
            return np.linalg.slogdet(full)[1]
        r, active = self.guarded(guards)
        return np.where(active, np.log(r), 0.0).sum(axis=1)

    def log_norm(self, guards: Guards = Guards()) -> np.ndarray:
        """Log of the normal density at distance 0, for each cluster."""
        if self.covariance in ("tied_full", "full"):
            dims = np.full(self.k, self.p)
        else:
            dims = self.guarded(guards)[1].sum(axis=1) if guards.nulls == "skip_rescale" else np.full(self.k, self.p)
        return -0.5 * (dims * math.log(2 * math.pi) + self.log_det(guards))

    def to_rows(self) -> list[tuple]:
        """(j, v, mean, var, weight), j and v from 1, for the diagonal covariances; of full ones the diagonal."""
        if self.covariance in ("tied_full", "full"):
            r = np.diagonal(np.broadcast_to(self.variances, (self.k, self.p, self.p)), axis1=1, axis2=2)
        else:
            r = self.row_variances()
        return [(j + 1, v + 1, float(self.means[j, v]), float(r[j, v]), float(self.weights[j])) for j in range(self.k) for v in range(self.p)]

    def as_tall(self, spark: SparkSession) -> DataFrame:
        """One row for each cluster and variable."""
        return spark.createDataFrame(self.to_rows(), "j int, v int, mean double, var double, weight double")

    def as_transposed(self, spark: SparkSession, guards: Guards = Guards()) -> DataFrame:
        """One row for each variable: c1..ck and 1/variance for each cluster (0 where a dimension is left out)."""
        r, active = self.guarded(guards)
        inverse = np.where(active, 1 / r, 0.0)
        rows = [(v + 1, *map(float, self.means[:, v]), *map(float, inverse[:, v])) for v in range(self.p)]
        cols = ", ".join([f"c{j + 1} double" for j in range(self.k)] + [f"q{j + 1} double" for j in range(self.k)])
        return spark.createDataFrame(rows, f"v int, {cols}")

    def as_wide(self, spark: SparkSession) -> DataFrame:
        """One row with every mean, variance and weight as a column: c<j>_<v>, r<j>_<v>, w<j>."""
        r = self.row_variances()
        cells = {f"c{j + 1}_{v + 1}": self.means[j, v] for j in range(self.k) for v in range(self.p)}
        cells |= {f"r{j + 1}_{v + 1}": r[j, v] for j in range(self.k) for v in range(self.p)} | {f"w{j + 1}": self.weights[j] for j in range(self.k)}
        return spark.createDataFrame([tuple(map(float, cells.values()))], ", ".join(f"{c} double" for c in cells))

    def canonical(self) -> MixtureParams:
        """Clusters in the order of their means; for comparisons only."""
        order = np.lexsort(self.means.T[::-1])
        v = self.variances[order] if self.covariance in ("diag", "full") else self.variances
        return replace(self, means=self.means[order], weights=self.weights[order], variances=v)

    def to_json(self) -> str:
        return json.dumps({"means": self.means.tolist(), "variances": self.variances.tolist(), "weights": self.weights.tolist(), "covariance": self.covariance, "n": self.n, "iteration": self.iteration, "names": list(self.names)})

    @classmethod
    def from_json(cls, text: str) -> MixtureParams:
        d = json.loads(text)
        return cls(np.array(d["means"]), np.array(d["variances"]), np.array(d["weights"]), d["covariance"], d["n"], d["iteration"], tuple(d["names"]))

    def save(self, spark: SparkSession, path: str, run_id: str = "run") -> None:
        """Append to a versioned model table (run_id, iter, model); any store that Spark can write."""
        spark.createDataFrame([(run_id, self.iteration, self.to_json())], "run_id string, iter int, model string").coalesce(1).write.mode("append").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str, run_id: str = "run") -> MixtureParams | None:
        """The latest iteration of a run, or None."""
        row = spark.read.parquet(path).filter(F.col("run_id") == run_id).orderBy("iter", ascending=False).first()
        return None if row is None else cls.from_json(row["model"])
