"""Synthetic mixtures that any SQL engine can reproduce: uniforms from an integer congruence, normals by Box-Muller."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import find_package

# A multiplicative congruence with a prime modulus, applied twice.
MODULUS, FACTOR = 2147483647, 48271


def uniform_sql(pid: str, stream: int, seed: int) -> str:
    """A uniform number in (0, 1) for a row and a stream, as SQL text for Spark and DuckDB alike."""
    start = f"(({pid}) * 7919 + {stream * 104729 + seed * 1299709 + 17}) % {MODULUS}"
    once = f"(({start}) * {FACTOR}) % {MODULUS}"
    twice = f"(({once}) * {FACTOR} + {stream + 1}) % {MODULUS}"
    return f"(CAST((({twice}) * {FACTOR}) % {MODULUS} AS DOUBLE) + 0.5) / {MODULUS + 1}.0"  # in doubles: Spark's decimals would be cut


def columns_sql(p: int, k: int, noise: float, seed: int, pid: str = "pid") -> list[str]:
    """SQL expressions for truth (cluster from 1, -1 for noise) and f1..fp; means lie on a line through a box of side 10 k."""
    u = lambda s: f"CAST({uniform_sql(pid, s, seed)} AS DOUBLE)"
    truth = f"CASE WHEN {u(0)} < {noise / (1 + noise)!r} THEN -1 ELSE CAST(floor({u(1)} * {k}) AS INT) + 1 END"
    out = [truth]
    for v in range(p):
        normal = f"sqrt(-2.0 * ln({u(2 + 2 * v)})) * cos(6.283185307179586 * {u(3 + 2 * v)})"
        center = f"10.0 * ((truth * {2 * v + 1}) % {k} + 1)"
        out.append(f"CASE WHEN truth = -1 THEN {10.0 * (k + 1)!r} * {u(2 + 2 * v)} ELSE {center} + {normal} END")
    return out


def mixture(spark: SparkSession, n: int, p: int, k: int, *, noise: float = 0.2, noise_mode: str = "add", seed: int = 1) -> DataFrame:
    """pid, f1..fp, truth. noise is the share of n that is uniform over the box: in addition to n, or in its place.

    Variances are 1 in every cluster and dimension; cluster j's mean in dimension v is 10 * ((j * (2 v + 1)) mod k + 1).
    """
    find_package(spark)
    total, share = (round(n * (1 + noise)), noise) if noise_mode == "add" else (n, noise / (1 - noise) if noise < 1 else 1e9)
    return mixture_of(spark.range(total).select(F.col("id").alias("pid")), p, k, noise=share, seed=seed)


def mixture_of(ids: DataFrame, p: int, k: int, *, noise: float = 0.2, seed: int = 1) -> DataFrame:
    """pid, f1..fp, truth: a point of the mixture for each id (pid) of a table; noise is the share of noise to the other points."""
    truth, *features = columns_sql(p, k, noise, seed)
    rows = ids.select("pid").withColumn("truth", F.expr(truth).cast("int"))
    return rows.select("pid", *[F.expr(x).cast("double").alias(f"f{v + 1}") for v, x in enumerate(features)], "truth")


def true_means(p: int, k: int):
    import numpy as np

    return np.array([[10.0 * ((j * (2 * v + 1)) % k + 1) for v in range(p)] for j in range(1, k + 1)])
