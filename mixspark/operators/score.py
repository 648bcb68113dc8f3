"""Scoring with a fitted model, and what clusters look like. One projection over one scan; no shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..params import Guards, MixtureParams
from ..sources.layouts import numbered, wide_to_packed
from .fused import soft


def _packed(points: DataFrame) -> DataFrame:
    return points if dict(points.dtypes).get("f", "").startswith("array") else wide_to_packed(numbered(points))


def soft_scores(points: DataFrame, model: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, x (array of memberships), d (array of distances), log_density."""
    return soft(_packed(points), model, guards).drop("f")


def assign(points: DataFrame, model: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, cluster (from 1; of equal memberships the lowest), prob."""
    return soft_scores(points, model, guards).select("pid", F.array_position("x", F.array_max("x")).cast("int").alias("cluster"), F.array_max("x").alias("prob"))


def memberships(points: DataFrame, model: MixtureParams, guards: Guards = Guards(), layout: str = "tall") -> DataFrame:
    """tall: pid, j, x; wide: pid, x1..xk; packed: pid, x."""
    s = soft_scores(points, model, guards)
    if layout == "tall":
        return s.select("pid", F.posexplode("x").alias("j", "x")).select("pid", (F.col("j") + 1).cast("int").alias("j"), "x")
    return s.select("pid", "x") if layout == "packed" else s.select("pid", *[F.get("x", F.lit(j)).alias(f"x{j + 1}") for j in range(model.k)])


def with_distance(points: DataFrame, model: MixtureParams, guards: Guards = Guards()) -> DataFrame:
    """pid, cluster, distance to it, and the least distance to any."""
    s = soft_scores(points, model, guards).select("pid", "d", F.array_position("x", F.array_max("x")).cast("int").alias("cluster"))
    return s.select("pid", "cluster", F.get("d", F.col("cluster") - 1).alias("distance"), F.array_min("d").alias("least"))


def outliers(points: DataFrame, model: MixtureParams, top: int = 10) -> DataFrame:
    """The points farthest from every mean."""
    return with_distance(points, model).orderBy(F.desc("least"), "pid").limit(top)


def typical(points: DataFrame, model: MixtureParams, per_cluster: int = 3) -> DataFrame:
    """The points nearest to each cluster's mean."""
    w = Window.partitionBy("cluster").orderBy("distance", "pid")
    return with_distance(points, model).withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= per_cluster).select("cluster", "rank", "pid", "distance")


def unscored(points: DataFrame, scores: DataFrame) -> DataFrame:
    """Points that have no score yet, for incremental scoring."""
    return points.join(scores.select("pid"), "pid", "left_anti")


def profile(spark, model: MixtureParams) -> DataFrame:
    """j, name, mean, std: clusters described by their variables."""
    rows = [(j, model.names[v - 1], m, max(r, 0.0) ** 0.5) for j, v, m, r, _ in model.to_rows()]
    return spark.createDataFrame(rows, "j int, name string, mean double, std double")


def shares(spark, model: MixtureParams) -> DataFrame:
    """j, weight, rank, cum: clusters by share of the points, with running total."""
    w = spark.createDataFrame([(j + 1, float(x)) for j, x in enumerate(model.weights)], "j int, weight double")
    order = Window.orderBy(F.desc("weight"), "j")
    return w.select("j", "weight", F.row_number().over(order).alias("rank"), F.sum("weight").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("cum"))
