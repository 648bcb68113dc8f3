"""The three layouts of a point set: wide (a column for each variable), tall (a row for each variable) and packed (an array)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .features import feature_names


def schema_for(k: int, p: int, layout: str) -> str:
    """DDL of points in a layout, or of the memberships of k clusters."""
    return {
        "wide": "pid long, " + ", ".join(f"f{v + 1} double" for v in range(p)),
        "tall": "pid long, v int, val double",
        "packed": "pid long, f array<double>",
        "members": "pid long, " + ", ".join(f"x{j + 1} double" for j in range(k)),
    }[layout]


def numbered(wide: DataFrame) -> DataFrame:
    """Features renamed f1..fp."""
    return wide.select(F.col("pid").cast("long").alias("pid"), *[F.col(c).cast("double").alias(f"f{i + 1}") for i, c in enumerate(feature_names(wide))])


def wide_to_packed(wide: DataFrame) -> DataFrame:
    return wide.select(F.col("pid").cast("long").alias("pid"), F.array(*[F.col(c).cast("double") for c in feature_names(wide)]).alias("f"))


def packed_to_wide(packed: DataFrame, p: int) -> DataFrame:
    return packed.select("pid", *[F.get("f", F.lit(v)).alias(f"f{v + 1}") for v in range(p)])


def packed_to_tall(packed: DataFrame) -> DataFrame:
    return packed.select("pid", F.posexplode("f").alias("v0", "val")).select("pid", (F.col("v0") + 1).cast("int").alias("v"), "val")


def wide_to_tall(wide: DataFrame) -> DataFrame:
    return packed_to_tall(wide_to_packed(wide))


def tall_to_wide(tall: DataFrame, p: int) -> DataFrame:
    return tall.groupBy("pid").pivot("v", list(range(1, p + 1))).agg(F.first("val")).select("pid", *[F.col(str(v)).alias(f"f{v}") for v in range(1, p + 1)])


def validate_points(points: DataFrame, full: bool = False, sample: float = 0.01, missing: bool = False) -> None:
    """Ids must be unique and not null, features finite (or missing, where that is allowed); by default ids are checked on a sample
    of id hashes (all rows of an id), features always."""
    names = feature_names(points)
    some = points.select("pid") if full else points.select("pid").filter(F.col("pid").isNull() | (F.pmod(F.xxhash64("pid"), F.lit(10_000)) < max(1, int(sample * 10_000))))
    repeated = some.groupBy("pid").count().filter("count > 1 or pid is null").limit(1)
    if not repeated.isEmpty():
        raise ValueError("point ids must be unique and not null")
    odd = lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    if missing:
        odd = lambda c: F.coalesce(~F.isnan(c) & (F.abs(c) == float("inf")), F.lit(False))
    wrong = F.lit(False)
    for c, kind in points.select(*names).dtypes:
        if kind.startswith("array"):
            wrong = wrong | F.col(c).isNull() | F.coalesce(F.exists(F.col(c).cast("array<double>"), odd), F.lit(False))
        else:
            wrong = wrong | odd(F.col(c).cast("double"))
    if not points.filter(wrong).limit(1).isEmpty():
        raise ValueError("features must be finite; see features.impute and Guards.missing")
