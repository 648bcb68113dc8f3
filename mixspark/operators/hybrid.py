"""Hybrid strategy: distances from tall points in one grouped aggregate with a column for each cluster, all else wide."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.numbers import literal
from ..params import Guards, MixtureParams
from ..sources.layouts import wide_to_tall
from . import wide
from .updates import Step, finish, keep_fixed, new_means, new_variances, null_dims


def distances(tall: DataFrame, params: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, d1..dk. The transposed parameters have p rows and are broadcast; if tall is partitioned by pid nothing is shuffled."""
    t = F.broadcast(params.as_transposed(tall.sparkSession, guards))
    return tall.join(t, "v").groupBy("pid").agg(*[F.expr(f"sum((val - c{j}) * (val - c{j}) * q{j})").alias(f"d{j}") for j in range(1, params.k + 1)])


densities, memberships = wide.densities, wide.memberships


def _run(plans: list[DataFrame], launch: str) -> list:
    if launch == "parallel":
        with ThreadPoolExecutor(len(plans)) as pool:
            return list(pool.map(lambda d: d.first(), plans))
    return [d.first() for d in plans]


def update_means(points: DataFrame, members: DataFrame, params: MixtureParams, launch: str = "single") -> tuple[np.ndarray, np.ndarray]:
    """Membership sums (k) and weighted sums (k x p) over the join by id: one aggregate, or one statement a cluster."""
    joined, k, p = points.join(members, "pid"), range(1, params.k + 1), range(1, params.p + 1)
    one = lambda j: [F.expr(f"sum(x{j})").alias(f"s{j}"), *[F.expr(f"sum(x{j} * f{v})").alias(f"m{j}_{v}") for v in p]]
    row = {}
    for r in [joined.agg(*[c for j in k for c in one(j)]).first()] if launch == "single" else _run([joined.agg(*one(j)) for j in k], launch):
        row |= r.asDict()
    return np.array([row[f"s{j}"] or 0.0 for j in k]), np.array([[row[f"m{j}_{v}"] or 0.0 for v in p] for j in k])


def update_weights(members: DataFrame, k: int) -> dict:
    """Membership sums and the log-likelihood in one aggregate."""
    return members.agg(F.count("*").alias("n"), F.sum("log_density").alias("llh"), F.count("log_density").alias("n_llh"), *[F.sum(f"x{j}").alias(f"s{j}") for j in range(1, k + 1)]).first().asDict()


def update_variances(points: DataFrame, members: DataFrame, means: np.ndarray, launch: str = "single") -> np.ndarray:
    """Scatter about the new means, k x p."""
    joined, (k, p) = points.join(members, "pid"), means.shape
    gap = lambda j, v: f"(f{v + 1} - {literal(means[j, v])})"
    one = lambda j: [F.expr(f"sum(x{j + 1} * {gap(j, v)} * {gap(j, v)})").alias(f"r{j}_{v}") for v in range(p)]
    row = {}
    for r in [joined.agg(*[c for j in range(k) for c in one(j)]).first()] if launch == "single" else _run([joined.agg(*one(j)) for j in range(k)], launch):
        row |= r.asDict()
    return np.array([[row[f"r{j}_{v}"] or 0.0 for v in range(p)] for j in range(k)])


class Hybrid:
    """The strategy protocol; launch: single, sequential or parallel statements for means and variances."""

    name = "hybrid"

    def __init__(self, launch: str = "single"):
        self.launch = launch

    def prepare(self, points: DataFrame) -> tuple[DataFrame, DataFrame]:
        by_id = points.repartition("pid").persist()
        return by_id, wide_to_tall(by_id)

    def estep(self, state: tuple[DataFrame, DataFrame], params: MixtureParams, guards: Guards) -> DataFrame:
        return memberships(densities(distances(state[1], params, guards), params, guards), params, guards)

    def mstep(self, state, resp: DataFrame, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        resp = resp.persist()
        w = update_weights(resp, params.k)
        s0, sums = update_means(state[0], resp, params, self.launch)
        means = new_means(s0, sums, params, guards)
        scatter = update_variances(state[0], resp, means, self.launch)
        resp.unpersist()
        new = finish(params, means, new_variances(scatter, s0, w["n"], params), s0, w["n"], guards)
        return Step(keep_fixed(new, params, fixed), w["llh"], w["n"], w["n_llh"], w["n"] - w["n_llh"], null_dims(params), int((s0 <= 0).sum()))

    def iteration(self, state, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        return self.mstep(state, self.estep(state, params, guards), params, guards, fixed)

    def release(self, state) -> None:
        state[0].unpersist()
