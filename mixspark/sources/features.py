"""Point sets from the given tables: one row for each point, a unique `pid` and double features."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.relational import in_slices
from ..session import cut
from .io import load

BASKET = ("weekday", "sales", "discount", "cost", "products", "categories")


def _baskets(spark: SparkSession, sf_dir: str, first: Column, first_name: str, how: str = "inner") -> DataFrame:
    """Basket features by order. Lines are summed up before the join with orders; part is broadcast only as Spark's size check allows."""
    part = load(spark, sf_dir, "part").select("p_partkey", "p_type", "p_retailprice")
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity", "l_extendedprice", "l_discount")
    sums = lines.join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(
        F.sum("l_extendedprice").alias("sales"),
        F.sum(F.col("l_extendedprice") * F.col("l_discount")).alias("discount"),
        F.sum(F.col("l_quantity") * F.col("p_retailprice")).alias("cost"),
        F.count_distinct("l_partkey").cast("double").alias("products"),
        F.count_distinct("p_type").cast("double").alias("categories"),
    )
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    joined = orders.join(sums, F.col("o_orderkey") == F.col("l_orderkey"), how)
    value = lambda c: F.coalesce(c, F.lit(0.0)).alias(c)
    return joined.select(F.col("o_orderkey").alias("pid"), first.cast("double").alias(first_name), *[value(c) for c in BASKET[1:]])


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _baskets(spark, sf_dir, F.expr("extract(DOW_ISO FROM o_orderdate)"), "weekday")


def baskets_null_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The hour of a date without time of day is always 0: a dimension of zero variance."""
    return _baskets(spark, sf_dir, F.hour("o_orderdate"), "hour")


def baskets_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders without lines stay, with zeros for what is missing."""
    return _baskets(spark, sf_dir, F.expr("extract(DOW_ISO FROM o_orderdate)"), "weekday", "left")


def line_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten features of order lines. Lines have no unique key: pid orders them by all their columns."""
    l = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
    part = load(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    j = l.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    rank = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
    return j.select(
        (F.col("l_orderkey") * 1000 + F.row_number().over(rank)).alias("pid"),
        F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("extendedprice"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"),
        F.col("l_linenumber").cast("double").alias("linenumber"), F.dayofyear("l_shipdate").cast("double").alias("ship_day"), F.expr("extract(DOW_ISO FROM l_shipdate)").cast("double").alias("ship_weekday"),
        F.col("p_size").cast("double").alias("p_size"), F.col("p_retailprice").alias("p_retailprice"), F.col("o_totalprice").alias("o_totalprice"),
    )


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hour, value, the number in props, how often the user occurs, and seconds since the user's event before."""
    e = in_slices(load(spark, sf_dir, "events"), "user_id", "ts", "event_id", ("value", "props"))
    gap = F.coalesce(F.timestamp_diff("MICROSECOND", "before", F.col("ts")), F.lit(0)) / 1e6
    return e.select(
        F.col("event_id").alias("pid"), F.hour("ts").cast("double").alias("hour"), "value", F.get_json_object("props", "$.k").cast("double").alias("k"),
        F.col("key_rows").cast("double").alias("user_events"), gap.alias("gap"),
    )


def customer_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recency in days, frequency and money of a customer's orders, and the account balance; customers without orders get zeros."""
    orders = load(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_totalprice")
    last = orders.agg(F.max("o_orderdate").alias("last"))
    own = orders.groupBy("o_custkey").agg(F.max("o_orderdate").alias("latest"), F.count("*").cast("double").alias("frequency"), F.sum("o_totalprice").alias("money"))
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal").join(own, F.col("c_custkey") == F.col("o_custkey"), "left").crossJoin(F.broadcast(last))
    return c.select(
        F.col("c_custkey").alias("pid"), F.coalesce(F.datediff("last", "latest"), F.lit(0)).cast("double").alias("recency"),
        F.coalesce("frequency", F.lit(0.0)).alias("frequency"), F.coalesce("money", F.lit(0.0)).alias("money"), F.col("c_acctbal").alias("acctbal"),
    )


def embedding_points(spark: SparkSession, sf_dir: str, p: int = 64) -> DataFrame:
    """Packed layout: the first p components as an array of doubles."""
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("pid"), F.slice("embedding", 1, p).cast("array<double>").alias("f"))


def document_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of documents: length, words, shares of digits, capitals, spaces and punctuation, lines, mean length of a word, share
    of lines that repeat another, and the language as 0/1 columns."""
    t = F.col("text")
    lines = F.split(t, "\n", -1)
    repeated = 1 - F.size(F.array_distinct(lines)) / F.size(lines)
    blanks = F.regexp_count(t, F.lit("[ \\n\\t\\r]"))
    n = F.greatest(F.length(t), F.lit(1)).cast("double")
    share = lambda of: (F.regexp_count(t, F.lit(of)) / n)
    words = F.regexp_count(t, F.lit("[^ \\n\\t\\r]+")).cast("double")
    return load(spark, sf_dir, "documents").select(
        F.col("doc_id").alias("pid"), F.length(t).cast("double").alias("chars"), words.alias("words"), share("[0-9]").alias("digits"), share("[A-Z]").alias("capitals"),
        share("[ \\n\\t\\r]").alias("blanks"), F.regexp_count(t, F.lit("\\n")).cast("double").alias("breaks"),
        share("[!-/:-@\\[-`{-~]").alias("punctuation"), ((F.length(t) - blanks) / F.greatest(words, F.lit(1.0))).alias("word_length"), repeated.alias("repeated_lines"), *one_hot(F.col("lang"), ("de", "en", "es", "fr"), "lang_"),
    )


def one_hot(c: Column, levels: Sequence[str], prefix: str) -> list[Column]:
    """0/1 columns, one for each level; a cluster's mean is then the share of its points with that level."""
    return [F.when(c == x, 1.0).otherwise(0.0).alias(f"{prefix}{x}") for x in levels]


def levels(df: DataFrame, col: str, most: int = 64) -> list[str]:
    """The levels of a categorical column; an error where there are more than `most`."""
    found = [r[0] for r in df.select(col).distinct().filter(F.col(col).isNotNull()).orderBy(col).limit(most + 1).collect()]
    if len(found) > most:
        raise ValueError(f"{col} has more than {most} levels")
    return found


def feature_names(points: DataFrame) -> list[str]:
    return [c for c in points.columns if c != "pid"]


def standardize(points: DataFrame) -> DataFrame:
    """Zero mean and unit variance for every feature; constant features become 0, missing ones stay missing.

    The statistics are read once and become literals, so later scans of the result are one projection.
    """
    names = feature_names(points)
    s = points.agg(*[F.avg(c).alias(f"m_{c}") for c in names], *[F.stddev_pop(c).alias(f"s_{c}") for c in names]).first()
    scaled = lambda c: (F.col(c) - s[f"m_{c}"]) / s[f"s_{c}"] if s[f"s_{c}"] else F.when(F.col(c).isNotNull(), 0.0)
    return points.select("pid", *[scaled(c).alias(c) for c in names])


def impute(points: DataFrame, how: str = "zero") -> DataFrame:
    """Nulls and NaNs become 0 or the feature's mean."""
    names = feature_names(points)
    clean = points.select("pid", *[F.when(~F.isnan(c), F.col(c)).alias(c) for c in names])
    if how == "zero":
        return clean.fillna(0.0, names)
    if how != "mean":
        raise ValueError(f"unknown imputation {how}")
    means = clean.agg(*[F.avg(c).alias(f"m_{c}") for c in names])
    return clean.crossJoin(F.broadcast(means)).select("pid", *[F.coalesce(c, f"m_{c}", F.lit(0.0)).alias(c) for c in names])


def assign_point_id(df: DataFrame, by: Sequence[str] | None = None) -> DataFrame:
    """A unique pid: from 1 on by a total order (reproducible), or whatever partitions give (persist it once).

    The order is kept in ranges: rows are sorted inside each, and a range begins where the ones before it end, so no task holds all.
    """
    if not by:
        return df.withColumn("pid", F.monotonically_increasing_id())
    place = F.monotonically_increasing_id()  # range in the upper bits, place inside it in the lower 33
    rows = cut(df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_at", place))
    part = F.shiftrightunsigned("_at", 33)
    sizes = rows.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    starts = sizes.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_start"))  # one row a range
    return rows.join(F.broadcast(starts), part == F.col("_part")).withColumn("pid", F.col("_start") + F.col("_at").bitwiseAND((1 << 33) - 1) + 1).drop("_at", "_part", "_start")
