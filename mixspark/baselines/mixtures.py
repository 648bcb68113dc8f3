"""Other ways to fit: on compressed points, on a sample, at the driver, and with MLlib."""

from __future__ import annotations

import os
import tempfile
from dataclasses import replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.ml.clustering import GaussianMixture, KMeans
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..driver import StopRule, fit
from ..operators.fused import member_matrix, moments
from ..operators.updates import from_moments, new_variances
from ..params import Guards, MixtureParams
from ..session import cut
from ..sources.features import feature_names
from ..sources.layouts import numbered, wide_to_packed


def local_em(points: DataFrame, start: MixtureParams, iterations: int = 10, guards: Guards = Guards(), most_rows: int | None = None, block_rows: int = 100_000) -> MixtureParams:
    """Export to one machine and fit there: one task takes all points, which is what makes it a baseline only.

    They go to a file on that machine's disk, and each iteration reads it twice in blocks of block_rows, so memory is bounded
    whatever the number of points. More than most_rows are refused, if that is given.
    """
    if most_rows is not None and points.limit(most_rows + 1).count() > most_rows:
        raise ValueError(f"more than {most_rows} points do not fit one machine")
    p = start.p

    def run(batches):
        with tempfile.TemporaryFile(dir=os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0] or None) as f:
            for b in batches:
                np.asarray(b.column(0).flatten().to_numpy(zero_copy_only=False), float).tofile(f)

            def blocks():
                f.seek(0)
                while len(y := np.fromfile(f, count=block_rows * p)):
                    yield y.reshape(-1, p)

            params = start
            for _ in range(iterations):
                params = _textbook_step(blocks, params, guards)[0]
            found = [params.means.ravel(), params.variances.ravel(), params.weights]
            yield pa.RecordBatch.from_arrays([*[pa.array([list(a)], pa.list_(pa.float64())) for a in found], pa.array([params.n], pa.int64())], names=["means", "variances", "weights", "n"])

    packed = points if dict(points.dtypes).get("f", "").startswith("array") else wide_to_packed(points)
    r = packed.select("f").repartition(1).mapInArrow(run, "means array<double>, variances array<double>, weights array<double>, n long").first()
    shaped = {c: np.array(r[c], float).reshape(getattr(start, c).shape) for c in ("means", "variances", "weights")}
    return replace(start, **shaped, n=r["n"], iteration=start.iteration + iterations)


def numpy_step(y: np.ndarray, params: MixtureParams, guards: Guards = Guards()) -> tuple[MixtureParams, float, int]:
    """One textbook iteration with two passes: the reference that tests hold strategies against."""
    return _textbook_step(lambda: [y], params, guards)


def _textbook_step(blocks, params: MixtureParams, guards: Guards) -> tuple[MixtureParams, float, int]:
    """One textbook iteration over the points in blocks(), which gives them anew for each of the two passes."""
    k, p = params.k, params.p
    s0, sums, llh, gone, n = np.zeros(k), np.zeros((k, p)), 0.0, 0, 0
    for y in blocks():
        x, log_density, _ = member_matrix(y, params, guards)
        s0, sums, llh = s0 + x.sum(axis=0), sums + x.T @ y, llh + float(np.nansum(log_density))
        gone, n = gone + int(np.isnan(log_density).sum()), n + len(y)
    means = np.where(s0[:, None] > 0, sums / np.where(s0 > 0, s0, 1)[:, None], params.means)
    scatter = np.zeros((k, p) if params.covariance in ("tied", "diag") else (k, p, p))
    for y in blocks():
        x = member_matrix(y, params, guards)[0]
        if params.covariance in ("tied", "diag"):
            scatter += np.stack([x[:, j] @ (y - means[j]) ** 2 for j in range(k)])
        else:
            scatter += np.stack([((y - means[j]) * x[:, j, None]).T @ (y - means[j]) for j in range(k)])
    new = replace(params, means=means, variances=new_variances(scatter, s0, n, params), weights=s0 / s0.sum(), n=n, iteration=params.iteration + 1)
    return new, llh, gone


def sample_only(points: DataFrame, k: int, fraction: float = 0.1, seed: int = 1, iterations: int = 10) -> MixtureParams:
    """A fit on a sample, used as it is."""
    from ..init import from_sample

    return from_sample(numbered(points), k, fraction, seed, iterations=iterations)


def summaries(points: DataFrame, model: MixtureParams, cells: float = 8) -> DataFrame:
    """n, sums and sums of squares of points that share their nearest component and their cell about its mean.

    A cell is a box of 1 / cells deviations a side; rows of a cell become one row, by a grouped aggregate that pre-combines in
    every task. Points far from every mean keep small cells of their own. Below one, cells are wider than a deviation; 0 is one cell.
    """
    names = feature_names(points)
    array = F.array(*[F.col(c).cast("double") for c in names])
    scale = F.array(*[F.lit(float(s)) for s in np.sqrt(np.maximum(model.row_variances().mean(axis=0), 1e-300))])
    cell = F.zip_with(array, scale, lambda v, s: F.round(v / s * cells).cast("int"))
    return points.select(cell.alias("cell"), *names).groupBy("cell").agg(F.count("*").cast("double").alias("n"), *[F.avg(c).alias(f"a{i}") for i, c in enumerate(names)], *[F.var_pop(c).alias(f"b{i}") for i, c in enumerate(names)])


def compressed_em(points: DataFrame, start: MixtureParams, iterations: int = 5, cells: float = 8, guards: Guards = Guards(), most_rows: int = 1_000_000) -> MixtureParams:
    """Fit on sufficient statistics of compressed points held in one memory, as in-memory EM over a bounded buffer does.

    Cells are widened until at most most_rows are left, in the end to one cell for all points, so what reaches the driver is
    bounded whatever the number of points, and every point counts.
    """
    table = summaries(points, start, cells).persist()
    while table.count() > most_rows:
        table.unpersist()
        if cells == 0:
            raise ValueError(f"one cell a pattern of nulls makes more than {most_rows} rows")
        cells = cells / 2 if cells > 2.0**-40 else 0
        table = summaries(points, start, cells).persist()
    pdf: pd.DataFrame = table.drop("cell").toPandas()
    table.unpersist()
    y, inner = (pdf[[f"{x}{i}" for i in range(start.p)]].to_numpy() for x in "ab")
    return _fit_rows(pdf["n"].to_numpy(), y, inner, start, iterations, guards)


def _fit_rows(n: np.ndarray, mean: np.ndarray, var: np.ndarray, model: MixtureParams, iterations: int, guards: Guards) -> MixtureParams:
    """Iterations over rows that stand for n points each. Spread inside a row is no information about means but is about variances."""
    for _ in range(iterations):
        s0, s1, s2, _, _, total = moments(mean, n, model, guards)
        x = member_matrix(mean, model, guards)[0] * n[:, None]
        model = from_moments(model, s0, s1, s2 + x.T @ var, int(total), guards)
    return model


def _merged(n: np.ndarray, mean: np.ndarray, var: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One row a group, with the count, mean and variance of all its points."""
    add = lambda x: np.bincount(group, x, minlength=group.max() + 1)
    total = add(n)
    centre = np.stack([add(n * c) for c in mean.T], axis=1) / total[:, None]
    gap = mean - centre[group]
    return total, centre, np.stack([add(n * c) for c in (var + gap * gap).T], axis=1) / total[:, None]


def squeeze(n: np.ndarray, mean: np.ndarray, var: np.ndarray, model: MixtureParams, most: int, sure: float, guards: Guards) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """At most `most` rows for the same points: rows that surely belong to a cluster (membership of `sure` or more) become one row of
    that cluster, and the others one row a cell, whose side is doubled until they fit."""
    x, _, d = member_matrix(mean, model, guards)
    best, certain = x.argmax(axis=1), (x.max(axis=1) >= sure) & (d.min(axis=1) <= model.p)
    scale = np.sqrt(np.maximum(model.row_variances().mean(axis=0), 1e-300))
    cells = 8.0
    while True:
        key = np.column_stack([best, certain, np.where(certain[:, None], 0.0, np.round(mean / scale * cells))])
        group = np.unique(key, axis=0, return_inverse=True)[1].ravel()
        if group.max() < most:
            return _merged(n, mean, var, group)
        cells = cells / 2 if cells > 2.0**-40 else 0.0


def buffered_rows(points: DataFrame, model: MixtureParams, buffer_rows: int = 20_000, sure: float = 0.99, refine: int = 1, most_rows: int = 200_000) -> DataFrame:
    """n, mean, var: at most most_rows rows that stand for all points, made in one scan with a buffer of bounded size in each task.

    Points stream into the buffer; when it is full the model is refined on it and half of it is freed by `squeeze`. Tasks' buffers are
    merged in the same way, eight at a time, until all fit one machine. Counts, means and variances of the whole stay exact.
    """
    if buffer_rows < 4 * (model.k + 1) or most_rows < buffer_rows:
        raise ValueError("the buffer must hold four rows a cluster, and the last machine one buffer")
    guards, p = Guards(underflow="logsumexp"), model.p

    def stream(batches):
        own, held = model, (np.empty(0), np.empty((0, p)), np.empty((0, p)))
        for b in batches:
            column = lambda c, b=b: np.asarray(b.column(c).flatten().to_numpy(zero_copy_only=False), float).reshape(-1, p)
            y = column("mean")
            fresh = (b.column("n").to_numpy(), y, column("var")) if "var" in b.schema.names else (np.ones(len(y)), y, np.zeros_like(y))
            for at in range(0, len(y), buffer_rows):
                held = tuple(np.concatenate([h, f[at : at + buffer_rows]]) for h, f in zip(held, fresh, strict=True))
                if len(held[0]) > buffer_rows:
                    own = _fit_rows(*held, own, refine, guards)
                    held = squeeze(*held, own, buffer_rows // 2, sure, guards)
        if len(held[0]):
            lists = [pa.array(list(h), pa.list_(pa.float64())) for h in held[1:]]
            yield pa.RecordBatch.from_arrays([pa.array(held[0]), *lists], names=["n", "mean", "var"])

    packed = points if dict(points.dtypes).get("f", "").startswith("array") else wide_to_packed(points)
    rows = cut(packed.select(F.col("f").alias("mean")).mapInArrow(stream, "n double, mean array<double>, var array<double>"))
    while (count := rows.count()) > most_rows:
        rows = cut(rows.repartition(-(-count // (8 * buffer_rows))).mapInArrow(stream, rows.schema))
    return rows


def buffered_em(points: DataFrame, start: MixtureParams, iterations: int = 5, guards: Guards = Guards(), **options) -> MixtureParams:
    """EM in bounded memory over one scan: fit on the rows that streaming buffers leave."""
    pdf = buffered_rows(points, start, **options).toPandas()
    return _fit_rows(pdf["n"].to_numpy(), np.stack(pdf["mean"]), np.stack(pdf["var"]), start, iterations, guards)


def _vectors(points: DataFrame) -> DataFrame:
    return VectorAssembler(inputCols=feature_names(points), outputCol="features").transform(points)


def mllib_gmm(points: DataFrame, k: int, iterations: int = 10, seed: int = 1) -> DataFrame:
    """j, weight, mean of MLlib's mixture with full covariances."""
    model = GaussianMixture(k=k, maxIter=iterations, seed=seed).fit(_vectors(points))
    rows = [(j + 1, float(w), [float(v) for v in g.mean]) for j, (w, g) in enumerate(zip(model.weights, model.gaussians, strict=True))]
    return points.sparkSession.createDataFrame(rows, "j int, weight double, mean array<double>")


def mllib_kmeans(points: DataFrame, k: int, iterations: int = 10, seed: int = 1) -> DataFrame:
    """j, mean of MLlib's K-means."""
    model = KMeans(k=k, maxIter=iterations, seed=seed).fit(_vectors(points))
    return points.sparkSession.createDataFrame([(j + 1, [float(v) for v in c]) for j, c in enumerate(model.clusterCenters())], "j int, mean array<double>")


def classical_em(points: DataFrame, k: int, seed: int = 1, iterations: int = 100):
    """Full fit from a random start, without a sample."""
    return fit(points, k, init="random", seed=seed, stop=StopRule(1e-3, iterations))
