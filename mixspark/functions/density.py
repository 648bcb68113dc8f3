"""Densities and memberships as column expressions, shared by all strategies."""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..params import Guards, MixtureParams


def normal_pdf(x: Column, mu, var) -> Column:
    """Univariate normal density."""
    return F.exp(-(x - mu) * (x - mu) / (2 * var)) / F.sqrt(2 * math.pi * var)


def log_normal(distance: Column, log_norm) -> Column:
    """Log of the multivariate normal density from the squared Mahalanobis distance."""
    return F.lit(log_norm) - distance / 2


def add(cols: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a + b, cols)


def total_density(densities: Sequence[Column]) -> Column:
    return add(densities)


def log_weights(params: MixtureParams, guards: Guards) -> list[float | None]:
    """Log of weight times the density at distance 0; None for a cluster without weight."""
    norm = params.log_norm(guards)
    return [float(math.log(w) + norm[j]) if w > 0 else None for j, w in enumerate(params.weights)]


def densities(distances: Sequence[Column], params: MixtureParams, guards: Guards) -> list[Column]:
    """Weighted density of each cluster."""
    return [F.lit(0.0) if a is None else F.exp(F.lit(a) - d / 2) for d, a in zip(distances, log_weights(params, guards), strict=True)]


def inverse_distance(distances: Sequence[Column]) -> list[Column]:
    """Memberships from inverse distances; where distances are 0, the mass is split among those clusters."""
    zeros = add([F.when(d == 0, 1.0).otherwise(0.0) for d in distances])
    inverse = add([F.try_divide(F.lit(1.0), d) for d in distances])
    return [F.when(zeros > 0, F.when(d == 0, F.lit(1.0) / zeros).otherwise(0.0)).otherwise(F.try_divide(F.lit(1.0), d) / inverse) for d in distances]


def memberships(distances: Sequence[Column], weighted: Sequence[Column], total: Column, params: MixtureParams, guards: Guards) -> tuple[list[Column], Column]:
    """Memberships of each cluster and the log-density (null for points whose total density vanishes)."""
    if guards.underflow == "logsumexp":
        logs = [F.lit(-math.inf) if a is None else F.lit(a) - d / 2 for d, a in zip(distances, log_weights(params, guards), strict=True)]
        top = F.greatest(*logs) if len(logs) > 1 else logs[0]
        mass = add([F.exp(g - top) for g in logs])
        return [F.exp(g - top) / mass for g in logs], top + F.ln(mass)
    log_density = F.when(total > 0, F.ln(total))
    if guards.underflow == "none":
        return [F.try_divide(g, total) for g in weighted], log_density
    spare = inverse_distance(distances)
    return [F.when(total > 0, F.try_divide(g, total)).otherwise(s) for g, s in zip(weighted, spare, strict=True)], log_density
