"""Statements of each strategy as SQL text for given sizes, run with spark.sql over temporary views."""

from __future__ import annotations

import math
import uuid
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame

from ..functions.numbers import literal
from ..operators.updates import new_variances
from ..params import Guards, MixtureParams


@dataclass(frozen=True)
class Stmt:
    name: str
    text: str


def _sum(parts: list[str]) -> str:
    return " + ".join(parts) or "0D"


def distance_stmt(strategy: str, k: int, p: int, points: str, tall: str, params: str) -> Stmt:
    """Distances from views: points (pid, f1..fp), tall (pid, v, val) and parameters in the strategy's form."""
    js, vs = range(1, k + 1), range(1, p + 1)
    if strategy == "wide":
        cols = ", ".join(f"{_sum([f'coalesce(try_divide((f{v} - c{j}_{v}) * (f{v} - c{j}_{v}), r{j}_{v}), 0D)' for v in vs])} AS d{j}" for j in js)
        return Stmt("distances", f"SELECT pid, {cols} FROM {points} CROSS JOIN {params}")
    if strategy == "tall":
        return Stmt("distances", f"SELECT pid, j, sum(coalesce(try_divide((val - mean) * (val - mean), var), 0D)) AS d FROM {tall} JOIN {params} USING (v) GROUP BY pid, j")
    return Stmt("distances", f"SELECT pid, {', '.join(f'sum((val - c{j}) * (val - c{j}) * q{j}) AS d{j}' for j in js)} FROM {tall} JOIN {params} USING (v) GROUP BY pid")


def tall_estep_stmts(log_weights: str) -> list[Stmt]:
    """Densities, their totals and guarded memberships, a row for each point and cluster; log_weights is a view (j, lw)."""
    return [
        Stmt("densities", f"SELECT pid, j, d, exp(lw - d / 2) AS g FROM {{distances}} JOIN {log_weights} USING (j)"),
        Stmt("totals", "SELECT pid, sum(g) AS total, sum(IF(d = 0, 1D, 0D)) AS zeros, sum(try_divide(1D, d)) AS inverse FROM {densities} GROUP BY pid"),
        Stmt("memberships", "SELECT pid, j, CASE WHEN total > 0 THEN g / total WHEN zeros > 0 THEN IF(d = 0, 1D / zeros, 0D) ELSE try_divide(1D, d) / inverse END AS x, CASE WHEN total > 0 THEN ln(total) END AS log_density FROM {densities} JOIN {totals} USING (pid)"),
    ]


def tall_mstep_stmts(tall: str) -> list[Stmt]:
    """Weights with the likelihood, weighted sums for means, and scatter about the new means (a view j, v, mean)."""
    return [
        Stmt("weights", "SELECT j, count(*) AS n, sum(log_density) AS llh, count(log_density) AS n_llh, sum(x) AS s FROM {memberships} GROUP BY j"),
        Stmt("means", f"SELECT j, v, sum(x * val) AS m FROM {tall} JOIN {{memberships}} USING (pid) GROUP BY j, v"),
        Stmt("scatter", f"SELECT j, v, sum(x * (val - mean) * (val - mean)) AS r FROM {tall} JOIN {{memberships}} USING (pid) JOIN {{means}} USING (j, v) GROUP BY j, v"),
    ]


def estep_stmts(k: int, distances: str, log_weights: list[float]) -> list[Stmt]:
    """Densities with their totals, then guarded memberships with the log-density, over a view of distances."""
    js = range(1, k + 1)
    g = ", ".join(f"exp({literal(a)} - d{j} / 2) AS g{j}" for j, a in zip(js, log_weights, strict=True))
    inverse = _sum([f"coalesce(try_divide(1D, d{j}), 0D)" for j in js])
    zeros = _sum([f"IF(d{j} = 0, 1D, 0D)" for j in js])
    dens = f"SELECT *, {_sum([f'g{j}' for j in js])} AS total, {inverse} AS inverse, {zeros} AS zeros FROM (SELECT *, {g} FROM {distances})"
    x = ", ".join(f"CASE WHEN total > 0 THEN g{j} / total WHEN zeros > 0 THEN IF(d{j} = 0, 1D / zeros, 0D) ELSE try_divide(1D, d{j}) / inverse END AS x{j}" for j in js)
    return [Stmt("densities", dens), Stmt("memberships", f"SELECT pid, {x}, CASE WHEN total > 0 THEN ln(total) END AS log_density FROM {{densities}}")]


def mstep_stmts(k: int, p: int, points: str, members: str) -> list[Stmt]:
    """Weights with the likelihood, weighted sums for means, and scatter about new means (named c<j>_<v> in the text)."""
    js, vs = range(1, k + 1), range(1, p + 1)
    return [
        Stmt("weights", f"SELECT count(*) AS n, sum(log_density) AS llh, count(log_density) AS n_llh, {', '.join(f'sum(x{j}) AS s{j}' for j in js)} FROM {members}"),
        Stmt("means", f"SELECT {', '.join(f'sum(x{j} * f{v}) AS m{j}_{v}' for j in js for v in vs)} FROM {points} JOIN {members} USING (pid)"),
        Stmt("scatter", f"SELECT {', '.join(f'sum(x{j} * (f{v} - {{c{j}_{v}}}) * (f{v} - {{c{j}_{v}}})) AS r{j}_{v}' for j in js for v in vs)} FROM {points} JOIN {members} USING (pid)"),
    ]


def statements(strategy: str, k: int, p: int, names: dict[str, str] | None = None) -> list[Stmt]:
    """The statements of one iteration of a strategy (wide, tall or hybrid) as text; places of values and of views that are made on
    the way stay open."""
    n = {"points": "points", "tall": "tall", "params": "params", "distances": "distances", "members": "members", "log_weights": "log_weights"} | (names or {})
    first = distance_stmt(strategy, k, p, n["points"], n["tall"], n["params"])
    if strategy == "tall":
        return [first, *tall_estep_stmts(n["log_weights"]), *tall_mstep_stmts(n["tall"])]
    return [first, *estep_stmts(k, n["distances"], [0.0] * k), *mstep_stmts(k, p, n["points"], n["members"])]


class _Views:
    """Temporary views under names of their own, dropped together."""

    def __init__(self, spark):
        self.spark, self.tag, self.names = spark, uuid.uuid4().hex[:12], []

    def put(self, name: str, df: DataFrame) -> str:
        view = f"mix_{name}_{self.tag}"
        df.createOrReplaceTempView(view)
        if view not in self.names:
            self.names.append(view)
        return view

    def drop(self) -> None:
        for v in self.names:
            self.spark.catalog.dropTempView(v)


def run_distances(tall: DataFrame, params: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """The hybrid distance statement, generated and run; the view is resolved when the frame is made, so it can be dropped."""
    spark = tall.sparkSession
    views = _Views(spark)
    try:
        return spark.sql(distance_stmt("hybrid", params.k, params.p, "", views.put("tall", tall), views.put("params", params.as_transposed(spark, guards))).text)
    finally:
        views.drop()


def _column_sums(views: _Views, strategy: str, names: dict[str, str], params: MixtureParams, guards: Guards):
    """Weights, means and scatter of one iteration of the wide or hybrid statements."""
    spark, k, p = views.spark, params.k, params.p
    table = views.put("params", params.as_wide(spark) if strategy == "wide" else params.as_transposed(spark, guards))
    dist = views.put("distances", spark.sql(distance_stmt(strategy, k, p, names["points"], names["tall"], table).text))
    norm = params.log_norm(guards)
    dens, memb = estep_stmts(k, dist, [math.log(w) + norm[j] if w > 0 else -1e300 for j, w in enumerate(params.weights)])
    members_df = spark.sql(memb.text.format(densities=views.put("densities", spark.sql(dens.text)))).persist()
    weights, means, scatter = mstep_stmts(k, p, names["points"], views.put("members", members_df))
    w, m = spark.sql(weights.text).first(), spark.sql(means.text).first()
    s0 = np.array([w[f"s{j + 1}"] for j in range(k)])
    c = np.array([[m[f"m{j + 1}_{v + 1}"] / s0[j] if s0[j] > 0 else params.means[j, v] for v in range(p)] for j in range(k)])
    r = spark.sql(scatter.text.format(**{f"c{j + 1}_{v + 1}": literal(c[j, v]) for j in range(k) for v in range(p)})).first()
    members_df.unpersist()
    return s0, c, np.array([[r[f"r{j + 1}_{v + 1}"] for v in range(p)] for j in range(k)]), w["n"]


def _row_sums(views: _Views, names: dict[str, str], params: MixtureParams, guards: Guards):
    """Weights, means and scatter of one iteration of the tall statements."""
    spark, k, p = views.spark, params.k, params.p
    norm = params.log_norm(guards)
    logs = [(j + 1, math.log(w) + float(norm[j]) if w > 0 else -1e300) for j, w in enumerate(params.weights)]
    made = {"log_weights": views.put("log_weights", spark.createDataFrame(logs, "j int, lw double"))}
    made["distances"] = views.put("distances", spark.sql(distance_stmt("tall", k, p, "", names["tall"], views.put("params", params.as_tall(spark))).text))
    kept = None
    for stmt in tall_estep_stmts(made["log_weights"]):
        df = spark.sql(stmt.text.format(**made))
        if stmt.name == "memberships":
            kept = df = df.persist()
        made[stmt.name] = views.put(stmt.name, df)
    weights, means, scatter = tall_mstep_stmts(names["tall"])
    s0, n = np.zeros(k), 0
    for r in spark.sql(weights.text.format(**made)).collect():
        s0[r["j"] - 1], n = r["s"], r["n"]
    c = np.array(params.means)
    for r in spark.sql(means.text.format(**made)).collect():
        if s0[r["j"] - 1] > 0:
            c[r["j"] - 1, r["v"] - 1] = r["m"] / s0[r["j"] - 1]
    made["means"] = views.put("means", spark.createDataFrame([(j + 1, v + 1, float(c[j, v])) for j in range(k) for v in range(p)], "j int, v int, mean double"))
    sc = np.zeros((k, p))
    for r in spark.sql(scatter.text.format(**made)).collect():
        sc[r["j"] - 1, r["v"] - 1] = r["r"]
    kept.unpersist()
    return s0, c, sc, n


def fit(points: DataFrame, params: MixtureParams, iterations: int, guards: Guards = Guards(), strategy: str = "hybrid") -> MixtureParams:
    """Iterations of a strategy by generated statements; the client only reads sums and writes text."""
    spark, p = points.sparkSession, params.p
    views = _Views(spark)
    try:
        names = {"points": views.put("points", points)}
        unpivot = ", ".join(f"{v}, f{v}" for v in range(1, p + 1))
        names["tall"] = views.put("tall", spark.sql(f"SELECT pid, stack({p}, {unpivot}) AS (v, val) FROM {names['points']}"))
        for _ in range(iterations):
            s0, c, sc, n = _row_sums(views, names, params, guards) if strategy == "tall" else _column_sums(views, strategy, names, params, guards)
            params = replace(params, means=c, variances=new_variances(sc, s0, n, params), weights=s0 / s0.sum(), n=n, iteration=params.iteration + 1)
        return params
    finally:
        views.drop()
