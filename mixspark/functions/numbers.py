"""Number formatting shared by plans and their SQL."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def literal(x: float) -> str:
    """A double as SQL text that both Spark and DuckDB read back exactly."""
    return f"CAST('{float(x)!r}' AS DOUBLE)"


def significant_sql(x: str, digits: int = 9) -> str:
    """SQL text that rounds x to significant digits; the same text gives the same double in Spark and DuckDB."""
    s = f"({digits - 1} - floor(log10(abs({x}))))"
    up, down = f"pow(10, greatest({s}, 0))", f"pow(10, greatest(-{s}, 0))"
    return f"CASE WHEN {x} IS NULL THEN NULL WHEN {x} = 0 THEN 0.0 + 0 * {x} ELSE round({x} * {up} / {down}) * {down} / {up} END"


def significant(x: str, digits: int = 9) -> Column:
    """significant_sql of a column, as double and under its own name."""
    return F.expr(f"CAST({significant_sql(x, digits)} AS DOUBLE)").alias(x)
