"""Background clusterers, each as a small Spark plan: for comparisons, not for production."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..params import MixtureParams
from ..session import cut
from ..sources.features import feature_names


def cf_summaries(points: DataFrame, radius: float) -> DataFrame:
    """n, mean, spread of micro-clusters: points that share a cell in which none is farther than radius from the cell's centre.

    A grouped aggregate that pre-combines in every task; the radius holds whatever the number of micro-clusters.
    """
    names = feature_names(points)
    side = 2 * radius / len(names) ** 0.5
    cell = [F.floor(F.col(c) / side).alias(f"g{i}") for i, c in enumerate(names)]
    sums = points.groupBy(*cell).agg(F.count("*").alias("n"), F.array(*[F.avg(c) for c in names]).alias("mean"), F.array(*[F.var_pop(c) for c in names]).alias("spread"))
    return sums.select("n", "mean", "spread")


def medoid_search(points: DataFrame, k: int, sample: int = 500, tries: int = 200, seed: int = 1) -> DataFrame:
    """k medoids by random swaps on a bounded sample."""
    names = feature_names(points)
    rows = points.orderBy(F.xxhash64(F.lit(seed), "pid"), "pid").limit(sample).toPandas()
    y, rng = rows[names].to_numpy(float), np.random.default_rng(seed)
    d = np.sqrt(((y[:, None] - y[None]) ** 2).sum(axis=2))
    chosen = list(rng.choice(len(y), min(k, len(y)), replace=False))
    cost = d[:, chosen].min(axis=1).sum()
    for _ in range(tries):
        swapped = list(chosen)
        swapped[rng.integers(len(chosen))] = int(rng.integers(len(y)))
        c = d[:, swapped].min(axis=1).sum()
        if c < cost:
            chosen, cost = swapped, c
    return points.sparkSession.createDataFrame([(j + 1, int(rows["pid"].iloc[i]), [float(v) for v in y[i]]) for j, i in enumerate(chosen)], "j int, pid long, mean array<double>")


def density_regions(points: DataFrame, eps: float, least: int, names: list[str] | None = None) -> DataFrame:
    """g0.. (cell), n, region: cells of side eps over all variables (or the named ones) with at least `least` points, joined where
    they share a face. A region is named after its least cell.

    Every round a cell takes the least label about it and then the label of the cell it is labelled with, until nothing changes.
    """
    names = names or feature_names(points)
    keys = [f"g{i}" for i in range(len(names))]
    cells = points.groupBy(*[F.floor(F.col(c) / eps).alias(k) for k, c in zip(keys, names, strict=True)]).agg(F.count("*").alias("n")).filter(F.col("n") >= least)
    cells = cut(cells.select(F.array(*keys).alias("cell"), "n").withColumn("region", F.col("cell")))
    beside = lambda c, i, d: F.transform(c, lambda x, at: F.when(at == i, x + d).otherwise(x))
    faces = F.array(*[beside(F.col("cell"), i, d) for i in range(len(names)) for d in (-1, 1)])
    while True:
        near = cells.select(F.explode(faces).alias("cell"), "region").groupBy("cell").agg(F.min("region").alias("low"))
        spread = cells.join(near, "cell", "left").select("cell", "n", F.least("region", F.coalesce("low", "region")).alias("new"), "region")
        jump = spread.select(F.col("cell").alias("new"), F.col("new").alias("next"))
        moved = cut(spread.join(jump, "new", "left").select("cell", "n", F.least("new", F.coalesce("next", "new")).alias("new"), "region"))
        cells = moved.select("cell", "n", F.col("new").alias("region"))
        if moved.filter("new <> region").isEmpty():
            return cells.select(*[F.get("cell", F.lit(i)).alias(k) for i, k in enumerate(keys)], "n", "region")


def grid_subspace(points: DataFrame, bins: int = 10, share: float = 0.1) -> DataFrame:
    """variables, cell, n: the dense cells of all subspaces, bottom up: a subspace is counted only if all of one variable less are dense.

    Each level is one scan in which a row gives one cell for every subspace that is left; a dense cell's projections are dense,
    so none is missed.
    """
    names = feature_names(points)
    s = points.agg(F.count("*").alias("n"), *[f(c).alias(f"{k}_{c}") for c in names for k, f in (("lo", F.min), ("hi", F.max))]).first()
    out = "variables array<int>, cell array<long>, n long"
    if not s["n"]:
        return points.sparkSession.createDataFrame([], out)
    place = lambda c: F.least(F.floor((F.col(c) - s[f"lo_{c}"]) / max((s[f"hi_{c}"] - s[f"lo_{c}"]) / bins, 1e-300)), F.lit(bins - 1))
    binned = cut(points.select(F.array(*[place(c) for c in names]).alias("b")))
    level, found = [(i,) for i in range(len(names))], []
    while level:
        cells = [F.struct(F.array(*map(F.lit, d)).alias("variables"), F.array(*[F.get("b", F.lit(i)) for i in d]).alias("cell")) for d in level]
        counts = binned.select(F.inline(F.array(*cells))).groupBy("variables", "cell").agg(F.count("*").alias("n"))
        found.append(cut(counts.filter(F.col("n") >= share * s["n"])))
        dense = {tuple(r[0]) for r in found[-1].select("variables").distinct().collect()}  # names of subspaces, not cells
        wider = {tuple(sorted({*a, *b})) for a in dense for b in dense if a[:-1] == b[:-1] and a < b}
        level = sorted(d for d in wider if all(d[:i] + d[i + 1 :] in dense for i in range(len(d))))
    every = found[0]
    for more in found[1:]:
        every = every.union(more)
    return every


def projected(points: DataFrame, labels: DataFrame, dims: int = 2) -> DataFrame:
    """cluster, name, spread: the variables in which each cluster of a partition (pid, cluster) is narrowest."""
    names = feature_names(points)
    j = points.join(labels, "pid")
    long = j.select("cluster", F.explode(F.array(*[F.struct(F.lit(c).alias("name"), F.col(c).cast("double").alias("val")) for c in names])).alias("s"))
    spread = long.groupBy("cluster", "s.name").agg(F.stddev_pop("s.val").alias("spread"))
    return spread.withColumn("rank", F.row_number().over(Window.partitionBy("cluster").orderBy("spread", "name"))).filter(F.col("rank") <= dims)


def hyperplane_grid(points: DataFrame, bins: int = 20) -> DataFrame:
    """name, cut, depth: for each variable the emptiest inner bin between two fuller ones, where an axis-parallel plane separates
    best (of equal depths the lowest); variables without such a bin are left out. One scan counts the bins of all variables."""
    names = feature_names(points)
    s = points.agg(*[f(c).alias(f"{k}_{c}") for c in names for k, f in (("lo", F.min), ("hi", F.max))]).first()
    width = {c: (s[f"hi_{c}"] - s[f"lo_{c}"]) / bins for c in names if s[f"lo_{c}"] is not None and s[f"hi_{c}"] > s[f"lo_{c}"]}
    spark = points.sparkSession
    if not width:
        return spark.createDataFrame([], "name string, cut double, depth long")
    place = [F.struct(F.lit(c).alias("name"), F.least(F.floor((F.col(c) - s[f"lo_{c}"]) / w), F.lit(bins - 1)).alias("b")) for c, w in width.items()]
    counts = points.select(F.inline(F.array(*place))).groupBy("name", "b").agg(F.count("*").alias("n"))
    all_bins = spark.createDataFrame([(c, float(s[f"lo_{c}"]), float(w)) for c, w in width.items()], "name string, lo double, w double").withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(bins - 1).cast("long"))))
    filled = all_bins.join(counts, ["name", "b"], "left").withColumn("n", F.coalesce("n", F.lit(0).cast("long")))
    in_order = Window.partitionBy("name").orderBy("b")
    beside = F.least(F.max("n").over(in_order.rowsBetween(Window.unboundedPreceding, -1)), F.max("n").over(in_order.rowsBetween(1, Window.unboundedFollowing)))
    depth = filled.withColumn("depth", beside - F.col("n")).filter(F.col("b").between(1, bins - 2))
    best = depth.groupBy("name").agg(F.max(F.struct("depth", (-F.col("b")).alias("minus"), (F.col("lo") + (F.col("b") + 0.5) * F.col("w")).alias("cut"))).alias("m"))
    return best.filter("m.depth > 0").select("name", "m.cut", "m.depth")


def agglomerate(model: MixtureParams, k: int) -> MixtureParams:
    """Merge the two closest components (by distance of means over pooled deviations, weighted) until k are left."""
    from dataclasses import replace

    while model.k > k:
        scale = np.sqrt(np.maximum(model.row_variances().mean(axis=0), 1e-300))
        m, w = model.means / scale, model.weights
        d = ((m[:, None] - m[None]) ** 2).sum(axis=2) * (w[:, None] * w[None] / (w[:, None] + w[None] + 1e-300))
        np.fill_diagonal(d, np.inf)
        a, b = np.unravel_index(d.argmin(), d.shape)
        keep = [j for j in range(model.k) if j != b]
        means, weights = model.means.copy(), model.weights.copy()
        means[a] = (w[a] * means[a] + w[b] * means[b]) / (w[a] + w[b])
        weights[a] += weights[b]
        v = model.variances[keep] if model.covariance in ("diag", "full") else model.variances
        model = replace(model, means=means[keep], weights=weights[keep], variances=v)
    return model
