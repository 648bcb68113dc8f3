"""Surrounding relational operators: gaps, as-of and interval joins, windows and sessions. Times are plain timestamps without zone."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def seconds(ts: Column) -> Column:
    """Whole seconds since 1970, independent of the session's time zone."""
    return F.timestamp_diff("SECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ts)


def micros(ts: Column) -> Column:
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ts)


def in_slices(events: DataFrame, key: str, ts: str, ident: str, keep: Sequence[str] = (), slice_seconds: int = 86_400) -> DataFrame:
    """ident, *keep, ts, before (time of the key's row before; null for its first) and key_rows (how many rows the key has).

    Rows are ordered within a key's time slices only. A head row a slice carries what the slices before it leave, so a key with
    many rows is spread over as many tasks as it has slices, and one row a slice is all that is ordered over a whole key.
    """
    rows = events.select(key, ident, ts, *keep, F.floor(seconds(F.col(ts)) / slice_seconds).alias("_slice"), F.lit(1).alias("_row"))
    by_key = Window.partitionBy(key)
    ends = events.select(key, F.col(ts).alias("_ts"), F.floor(seconds(F.col(ts)) / slice_seconds).alias("_slice")).groupBy(key, "_slice").agg(F.max("_ts").alias("_last"), F.count("*").alias("_n"))
    heads = ends.select(key, "_slice", F.max("_last").over(by_key.orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)).alias(ts), F.sum("_n").over(by_key).alias("_total"), F.lit(0).alias("_row"))
    of_slice = Window.partitionBy(key, "_slice")
    both = rows.unionByName(heads, allowMissingColumns=True)
    seen = both.withColumn("before", F.lag(ts).over(of_slice.orderBy("_row", ts, ident))).withColumn("key_rows", F.max("_total").over(of_slice))
    return seen.filter("_row = 1").select(ident, *keep, ts, "before", "key_rows")


def gaps(events: DataFrame, key: str, ts: str, ident: str, slice_seconds: int = 86_400) -> DataFrame:
    """ident, gap: seconds since the key's row before; 0 for its first."""
    return in_slices(events, key, ts, ident, slice_seconds=slice_seconds).select(ident, (F.coalesce(F.timestamp_diff("MICROSECOND", "before", F.col(ts)), F.lit(0)) / 1e6).alias("gap"))


def as_of(left: DataFrame, right: DataFrame, left_ts: str, right_ts: str, values: Sequence[str], by: Sequence[str] = (), slice_seconds: int = 86_400) -> DataFrame:
    """left with the values of the latest right row at or before it (rows without one are dropped).

    Both sides are put in one sequence; only within a time slice (and the keys in `by`) are rows ordered. What a slice inherits
    comes from its last right row and those before it, one row a slice; so without keys no single task holds all rows.
    """
    slot = lambda ts: F.floor(seconds(F.col(ts)) / slice_seconds)
    tag = F.struct(F.col(right_ts).alias("t"), *values)
    r = right.select(*by, slot(right_ts).alias("slot"), tag.alias("tag"))
    l = left.withColumn("slot", slot(left_ts)).withColumn("is_left", F.lit(1))
    ends = r.groupBy(*by, "slot").agg(F.max("tag").alias("last"))
    lanes = l.select(*by, "slot").union(ends.select(*by, "slot")).distinct().join(ends, [*by, "slot"], "left")
    earlier = Window.partitionBy(*by).orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    inherited = lanes.withColumn("inherited", F.last("last", ignorenulls=True).over(earlier)).select(*by, "slot", "inherited")
    rows = l.unionByName(r.select(*by, "slot", "tag", F.lit(0).alias("is_left"), F.col("tag.t").alias(left_ts)), allowMissingColumns=True)
    order = Window.partitionBy(*by, "slot").orderBy(left_ts, "is_left").rowsBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("seen", F.last("tag", ignorenulls=True).over(order)).filter("is_left = 1").join(inherited, [*by, "slot"], "left")
    best = F.coalesce("seen", "inherited")
    return found.filter(best.isNotNull()).select(*left.columns, *[best[v].alias(v) for v in values])


def interval_pairs(events: DataFrame, key: str, ts: str, ident: str, within: int) -> DataFrame:
    """first_id, second_id: pairs of a key's rows at most `within` seconds apart. Rows meet in time buckets, a row's own and the next,
    so a key with many rows is paired only near in time."""
    e = events.select(key, F.col(ident).alias("i"), micros(F.col(ts)).alias("t")).withColumn("bucket", F.floor(F.col("t") / (within * 1_000_000)))
    a = e.select(key, F.col("i").alias("first_id"), F.col("t").alias("t1"), F.explode(F.array("bucket", F.col("bucket") + 1)).alias("bucket"))
    b = e.select(key, F.col("i").alias("second_id"), F.col("t").alias("t2"), "bucket")
    near = (F.col("t2") - F.col("t1")).between(0, within * 1_000_000) & ((F.col("t2") > F.col("t1")) | (F.col("second_id") > F.col("first_id")))
    return a.join(b, [key, "bucket"]).filter(near).select("first_id", "second_id")


def windows(events: DataFrame, size: str, slide: str | None = None, ts: str = "ts", value: str = "value") -> DataFrame:
    """start, stop (seconds since 1970), n, total over tumbling or sliding windows."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return events.groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.sum(value).alias("total")).select(seconds(F.col("w.start")).alias("start"), seconds(F.col("w.end")).alias("stop"), "n", "total")


def sessions(events: DataFrame, key: str, gap: str, ts: str = "ts", value: str = "value") -> DataFrame:
    """key, start_us, stop_us, n, total of sessions that end after a gap without rows."""
    out = events.groupBy(key, F.session_window(ts, gap).alias("w")).agg(F.count("*").alias("n"), F.sum(value).alias("total"))
    return out.select(key, micros(F.col("w.start")).alias("start_us"), micros(F.col("w.end")).alias("stop_us"), "n", "total")
