"""Tall strategy: a row for each point and variable; every step is a join and a grouped sum."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.density import log_weights
from ..params import Guards, MixtureParams
from ..sources.layouts import wide_to_tall
from .updates import Step, finish, keep_fixed, new_means, new_variances, null_dims


def _tall_params(tall: DataFrame, params: MixtureParams, guards: Guards, hint: str = "BROADCAST") -> DataFrame:
    r, active = params.guarded(guards)
    rows = [(j + 1, v + 1, float(params.means[j, v]), float(1 / r[j, v]) if active[j, v] else 0.0) for j in range(params.k) for v in range(params.p)]
    return tall.sparkSession.createDataFrame(rows, "j int, v int, mean double, inverse double").hint(hint)


def distances(tall: DataFrame, params: MixtureParams, guards: Guards = Guards(), hint: str = "BROADCAST") -> DataFrame:
    """pid, j, d. The parameter table has k * p rows, whatever the data, and is broadcast; other hints are there to compare."""
    gap = F.col("val") - F.col("mean")
    return tall.join(_tall_params(tall, params, guards, hint), "v").groupBy("pid", "j").agg(F.sum(gap * gap * F.col("inverse")).alias("d"))


def densities(dist: DataFrame, params: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, j, d, g, log_g: weighted density; g is 0 and log_g null for clusters without weight."""
    rows = [(j + 1, a) for j, a in enumerate(log_weights(params, guards))]
    w = F.broadcast(dist.sparkSession.createDataFrame(rows, "j int, log_weight double"))
    log_g = F.col("log_weight") - F.col("d") / 2
    return dist.join(w, "j").select("pid", "j", "d", F.coalesce(F.exp(log_g), F.lit(0.0)).alias("g"), log_g.alias("log_g"))


def memberships(dens: DataFrame, params: MixtureParams, guards: Guards = Guards(), mode: str = "window") -> DataFrame:
    """pid, j, d, x, log_density. window: totals beside the rows; join: totals by aggregate and join back."""
    sums = {
        "total": F.sum("g"), "zeros": F.sum(F.when(F.col("d") == 0, 1.0).otherwise(0.0)), "inverse": F.sum(F.try_divide(F.lit(1.0), F.col("d"))), "top": F.max("log_g"),
    }
    if mode == "window":
        by_point = Window.partitionBy("pid")
        t = dens.select("*", *[c.over(by_point).alias(n) for n, c in sums.items()])
    else:
        t = dens.join(dens.groupBy("pid").agg(*[c.alias(n) for n, c in sums.items()]), "pid")
    if guards.underflow == "logsumexp":
        mass = F.coalesce(F.exp(F.col("log_g") - F.col("top")), F.lit(0.0))
        t = t.withColumn("mass", mass)
        by_point = Window.partitionBy("pid")
        t = t.withColumn("all", F.sum("mass").over(by_point))
        return t.select("pid", "j", "d", (F.col("mass") / F.col("all")).alias("x"), (F.col("top") + F.ln("all")).alias("log_density"))
    spare = F.when(F.col("zeros") > 0, F.when(F.col("d") == 0, 1.0 / F.col("zeros")).otherwise(0.0)).otherwise(F.try_divide(F.lit(1.0), F.col("d")) / F.col("inverse"))
    usual = F.try_divide(F.col("g"), F.col("total"))
    x = usual if guards.underflow == "none" else F.when(F.col("total") > 0, usual).otherwise(spare)
    return t.select("pid", "j", "d", x.alias("x"), F.when(F.col("total") > 0, F.ln("total")).alias("log_density"))


def update_weights(members: DataFrame) -> DataFrame:
    """j, weight sum: memberships summed by cluster, and the log-density of points counted once (in cluster 1)."""
    first = F.when(F.col("j") == 1, F.col("log_density"))
    return members.groupBy("j").agg(F.sum("x").alias("s0"), F.sum(first).alias("llh"), F.count(first).alias("n_llh"), F.count("*").alias("n"))


def update_means(tall: DataFrame, members: DataFrame) -> DataFrame:
    """j, v, mean: weighted products summed by cluster and variable over the join by id."""
    return tall.join(members.select("pid", "j", "x"), "pid").groupBy("j", "v").agg(F.sum(F.col("x") * F.col("val")).alias("s1"), F.sum("x").alias("s0")).select("j", "v", F.try_divide("s1", "s0").alias("mean"), "s1")


def update_variances(tall: DataFrame, members: DataFrame, means: DataFrame) -> DataFrame:
    """j, v, scatter about the new means."""
    gap = F.col("val") - F.col("mean")
    return tall.join(F.broadcast(means.select("j", "v", "mean")), "v").join(members.select("pid", "j", "x"), ["pid", "j"]).groupBy("j", "v").agg(F.sum(F.col("x") * gap * gap).alias("scatter"))


class Tall:
    """The strategy protocol; points are turned to rows and partitioned by id once, which later joins and groups reuse."""

    name = "tall"

    def __init__(self, mode: str = "window"):
        self.mode = mode

    def prepare(self, points: DataFrame) -> DataFrame:
        return wide_to_tall(points.repartition("pid")).persist()

    def estep(self, state: DataFrame, params: MixtureParams, guards: Guards) -> DataFrame:
        return memberships(densities(distances(state, params, guards), params, guards), params, guards, self.mode)

    def mstep(self, state: DataFrame, resp: DataFrame, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        resp = resp.persist()
        k, p = params.k, params.p
        w = {r["j"]: r for r in update_weights(resp).collect()}
        s0 = np.array([(w[j + 1]["s0"] or 0.0) if j + 1 in w else 0.0 for j in range(k)])
        n, llh, n_llh = w[1]["n"], w[1]["llh"], w[1]["n_llh"]
        sums = np.zeros((k, p))
        for r in update_means(state, resp).collect():
            sums[r["j"] - 1, r["v"] - 1] = r["s1"] or 0.0
        means = new_means(s0, sums, params, guards)
        table = state.sparkSession.createDataFrame([(j + 1, v + 1, float(means[j, v])) for j in range(k) for v in range(p)], "j int, v int, mean double")
        scatter = np.zeros((k, p))
        for r in update_variances(state, resp, table).collect():
            scatter[r["j"] - 1, r["v"] - 1] = r["scatter"] or 0.0
        resp.unpersist()
        new = finish(params, means, new_variances(scatter, s0, n, params), s0, n, guards)
        return Step(keep_fixed(new, params, fixed), llh, n, n_llh, n - n_llh, null_dims(params), int((s0 <= 0).sum()))

    def iteration(self, state: DataFrame, params: MixtureParams, guards: Guards, fixed: tuple[str, ...] = ()) -> Step:
        return self.mstep(state, self.estep(state, params, guards), params, guards, fixed)

    def release(self, state: DataFrame) -> None:
        state.unpersist()
