"""Functions for SQL users: a temporary SQL function for the normal density, a pandas aggregate and table functions."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import DoubleType, IntegerType, StructType


def register_sql(spark: SparkSession) -> None:
    """mix_normal_pdf(x, mu, var) as a SQL function, which Catalyst inlines."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mix_normal_pdf(x DOUBLE, mu DOUBLE, var DOUBLE) RETURNS DOUBLE RETURN exp(-(x - mu) * (x - mu) / (2 * var)) / sqrt(2 * pi() * var)")


@F.pandas_udf(DoubleType())
def weighted_mean(x: pd.Series, f: pd.Series) -> float:
    """Aggregate: mean of f weighted by x; 0 where the weights sum to 0."""
    s = float(x.sum())
    return float((x * f).sum()) / s if s else 0.0


@udtf(returnType=StructType().add("j", IntegerType()).add("mean", DoubleType()))
class GridInit:
    """Table function: k means evenly between lo and hi."""

    def eval(self, lo: float, hi: float, k: int):
        for j in range(k):
            yield j + 1, lo + (j + 0.5) / k * (hi - lo)


@udtf(returnType=StructType().add("j", IntegerType()).add("v", IntegerType()).add("mean", DoubleType()).add("weight", DoubleType()))
class UnpackModel:
    """Table function: a model's JSON as rows."""

    def eval(self, model: str):
        d = json.loads(model)
        for j, (means, w) in enumerate(zip(d["means"], d["weights"], strict=True)):
            for v, m in enumerate(means):
                yield j + 1, v + 1, float(m), float(w)
