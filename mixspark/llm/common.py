"""Shared plumbing: table scans, lineage cuts in the shared folder, joins with few rows, what workers keep."""

from __future__ import annotations

import gc

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut, find_package, remove, shared_folder

__all__ = ["cut", "cut_narrow", "find_package", "held", "join_few", "let_go", "remove", "shared_folder", "slices", "table"]

#: Rows up to which a table of a few numbers is broadcast; every such table is counted first.
FEW = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    find_package(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cut_narrow(df: DataFrame, per_part: int = 200_000) -> DataFrame:
    """cut for rows of a few numbers: read back in as many partitions as they are worth, so that later shuffles write few files."""
    done = cut(df)
    return done.coalesce(max(1, done.count() // per_part))


def join_few(many: DataFrame, few: DataFrame, on: str | list[str], how: str = "inner", most: int | None = None, salts: int = 32) -> DataFrame:
    """many joined with few (distinct by `on`), so that a value of `on` with most rows of many doesn't go to one task: few is
    broadcast up to `most` (FEW) rows, counted first; beyond that it is repeated for each salt and the rows of many are salted."""
    few = cut_narrow(few)
    if few.count() <= (FEW if most is None else most):
        return many.join(F.broadcast(few), on, how)
    salted = many.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)))
    repeated = few.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)).cast("array<long>")))
    return salted.join(repeated, [*([on] if isinstance(on, str) else on), "_salt"], how).drop("_salt")


_held: dict = {}


def held(key: tuple, make):
    """What a worker process keeps between tasks: one object at a time, so that a worker that goes on to another operator or
    vocabulary lets the tables and memories of the one before go."""
    if key not in _held:
        let_go()
        _held[key] = make()
    return _held[key]


#: Rows of an Arrow batch that Python objects are made of at a time.
SLICE_ROWS = 1000


def slices(batches):
    """The batches in parts of bounded rows, so that a worker holds the texts of one part only as Python objects; what Arrow's pool
    keeps in reserve is given back at the end."""
    for b in batches:
        for at in range(0, b.num_rows, SLICE_ROWS):
            yield b.slice(at, SLICE_ROWS)
    pa.default_memory_pool().release_unused()


def let_go() -> None:
    if _held:
        _held.clear()
        gc.collect()
