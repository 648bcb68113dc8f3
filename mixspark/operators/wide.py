"""Wide strategy: a column for each variable and cluster. Expressions are SQL text, which plans faster than nested columns."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.density import densities as weighted_densities
from ..functions.density import memberships as guarded_memberships
from ..functions.density import total_density
from ..functions.numbers import literal
from ..params import Guards, MixtureParams
from .updates import Step, finish, keep_fixed, new_means, new_variances, null_dims


def distance_sql(params: MixtureParams, j: int, guards: Guards, bind: str = "literal", dims: range | None = None) -> str:
    """Squared Mahalanobis distance to cluster j over the dimensions that count."""
    r, active = params.guarded(guards)
    terms = []
    for v in dims or range(params.p):
        if active[j, v]:
            mean = literal(params.means[j, v]) if bind == "literal" else f"c{j + 1}_{v + 1}"
            var = literal(r[j, v]) if bind == "literal" or guards.nulls in ("unit", "floor") else f"r{j + 1}_{v + 1}"
            terms.append(f"(f{v + 1} - {mean}) * (f{v + 1} - {mean}) / {var}")
    return " + ".join(terms) or "CAST(0 AS DOUBLE)"


def distances(points: DataFrame, params: MixtureParams, guards: Guards = Guards(), *, bind: str = "literal", split: int | None = None) -> DataFrame:
    """points with d1..dk. bind: parameters as literals, or by a cross join with a one-row table (two rows cannot occur: it is built
    here). split: dimensions of one expression; longer sums are staged over several projections."""
    if bind == "cross":
        points = points.crossJoin(F.broadcast(params.as_wide(points.sparkSession)))
    if split is None or split >= params.p:
        return points.selectExpr("pid", *[f"f{v + 1}" for v in range(params.p)], *[f"{distance_sql(params, j, guards, bind)} AS d{j + 1}" for j in range(params.k)])
    keep = ["pid"] + [f"f{v + 1}" for v in range(params.p)] + (points.columns[params.p + 1 :] if bind == "cross" else [])
    staged = points
    for a in range(0, params.p, split):
        parts = [f"{f'd{j + 1} + ' if a else ''}{distance_sql(params, j, guards, bind, range(a, min(params.p, a + split)))} AS d{j + 1}" for j in range(params.k)]
        staged = staged.selectExpr(*keep, *parts)
    return staged.selectExpr("pid", *[f"f{v + 1}" for v in range(params.p)], *[f"d{j + 1}" for j in range(params.k)])


def densities(dist: DataFrame, params: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """dist with weighted densities g1..gk and their total."""
    g = weighted_densities([F.col(f"d{j + 1}") for j in range(params.k)], params, guards)
    out = dist.select("*", *[c.alias(f"g{j + 1}") for j, c in enumerate(g)])
    return out.withColumn("total", total_density([F.col(f"g{j + 1}") for j in range(params.k)]))


def memberships(dens: DataFrame, params: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, f1..fp (where there), x1..xk, log_density (null where the total vanishes)."""
    k = range(1, params.k + 1)
    x, log_density = guarded_memberships([F.col(f"d{j}") for j in k], [F.col(f"g{j}") for j in k], F.col("total"), params, guards)
    features = [c for c in dens.columns if c.startswith("f") and c[1:].isdigit()]
    return dens.select("pid", *features, *[c.alias(f"x{j}") for j, c in zip(k, x, strict=True)], log_density.alias("log_density"))


def estep(points: DataFrame, params: MixtureParams, guards: Guards = Guards(), **how) -> DataFrame:
    return memberships(densities(distances(points, params, guards, **how), params, guards), params, guards)


def mstep(resp: DataFrame, params: MixtureParams, guards: Guards = Guards(), *, points: DataFrame | None = None, mode: str = "single", fixed: tuple[str, ...] = ()) -> Step:
    """Next parameters from memberships.

    single: all sums of a pass in one aggregate; memberships stand beside the coordinates, so no join is needed.
    per_cluster: one statement a cluster with a join of points and memberships by id, for means and again for variances.
    """
    k, p = params.k, params.p
    if mode == "single":
        sums = resp.agg(
            F.count("*").alias("n"), F.sum("log_density").alias("llh"), F.count("log_density").alias("n_llh"),
            *[F.expr(f"sum(x{j + 1})").alias(f"s{j}") for j in range(k)], *[F.expr(f"sum(x{j + 1} * f{v + 1})").alias(f"m{j}_{v}") for j in range(k) for v in range(p)],
        ).first()
        s0 = np.array([sums[f"s{j}"] or 0.0 for j in range(k)])
        means = new_means(s0, np.array([[sums[f"m{j}_{v}"] or 0.0 for v in range(p)] for j in range(k)]), params, guards)
        gap = lambda j, v: f"(f{v + 1} - {literal(means[j, v])})"
        second = resp.agg(*[F.expr(f"sum(x{j + 1} * {gap(j, v)} * {gap(j, v)})").alias(f"r{j}_{v}") for j in range(k) for v in range(p)]).first()
        scatter = np.array([[second[f"r{j}_{v}"] or 0.0 for v in range(p)] for j in range(k)])
        n, llh, n_llh = sums["n"], sums["llh"], sums["n_llh"]
    else:
        member = resp.select("pid", *[f"x{j + 1}" for j in range(k)], "log_density")
        joined = points.join(member, "pid")
        one = lambda j: joined.agg(F.lit(j).alias("j"), F.sum(f"x{j + 1}").alias("s"), *[F.expr(f"sum(x{j + 1} * f{v + 1})").alias(f"m{v}") for v in range(p)])
        rows = sorted(_stacked([one(j) for j in range(k)]).collect(), key=lambda r: r["j"])
        s0 = np.array([r["s"] or 0.0 for r in rows])
        means = new_means(s0, np.array([[r[f"m{v}"] or 0.0 for v in range(p)] for r in rows]), params, guards)
        gap = lambda j, v: f"(f{v + 1} - {literal(means[j, v])})"
        two = lambda j: joined.agg(F.lit(j).alias("j"), *[F.expr(f"sum(x{j + 1} * {gap(j, v)} * {gap(j, v)})").alias(f"r{v}") for v in range(p)])
        scatter = np.array([[r[f"r{v}"] or 0.0 for v in range(p)] for r in sorted(_stacked([two(j) for j in range(k)]).collect(), key=lambda r: r["j"])])
        n, llh, n_llh = member.agg(F.count("*"), F.sum("log_density"), F.count("log_density")).first()
    new = finish(params, means, new_variances(scatter, s0, n, params), s0, n, guards)
    return Step(keep_fixed(new, params, fixed), llh, n, n_llh, n - n_llh, null_dims(params), int((s0 <= 0).sum()))


def _stacked(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


class Wide:
    """The strategy protocol over wide points (pid, f1..fp)."""

    name = "wide"

    def __init__(self, mode: str = "single", bind: str = "literal", split: int | None = None):
        self.mode, self.how = mode, {"bind": bind, "split": split}

    def prepare(self, points: DataFrame) -> DataFrame:
        return points

    def estep(self, state: DataFrame, params: MixtureParams, guards: Guards) -> DataFrame:
        return estep(state, params, guards, **self.how)

    def mstep(self, state: DataFrame, resp: DataFrame, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        return mstep(resp, params, guards, points=state, mode=self.mode, fixed=fixed)

    def iteration(self, state: DataFrame, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        return self.mstep(state, self.estep(state, params, guards), params, guards, fixed)

    def release(self, state: DataFrame) -> None:
        pass
