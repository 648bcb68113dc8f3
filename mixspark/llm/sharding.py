"""Sharding by proportional stratified interleaving.

Rows of a source are shuffled by a seeded digest of their id and ranked; rank r of n rows becomes the fraction (2r + 1) / 2n.
Sorted by fraction, every stretch of the sequence holds the sources in their proportions, so cutting it into equal stretches
gives shards that match the mixture, with counts at most one apart.

Both rankings go through histograms: rows fall into buckets of the digest (per source) or of the fraction, bucket counts are
pre-aggregated and summed up, and only inside a bucket are rows ordered. Bucket numbers follow the row count, so no task
holds more than a few buckets of `per_bucket` rows, even where one source has most rows. Only ids, sizes and digests are
shuffled, never texts.

Null texts have size 8 and the checksum of nothing; null sources are a source of their own; null ids and rows that repeat an
id are ordered by checksum and size, and rows equal in all of these are interchangeable. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut


def interleaved_shards(docs: DataFrame, shards: int = 24, *, seed: str = "mix", id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", per_bucket: int = 4096) -> DataFrame:
    """id, size, text_crc32, law, shard (0 to shards - 1), slot (from 0 without gaps), grown_shard (null: law `rows`)."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    slim = docs.select(
        F.col(id_col).alias("id"),
        F.col(source_col).cast("string").alias("stratum"),
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("crc"),
        F.md5(F.concat_ws(":", F.lit(seed), F.col(id_col).cast("string"))).alias("digest"),
    )
    slim = cut(slim)
    total = slim.count()
    buckets = max(1, total // per_bucket)
    # rank within the source: buckets of the digest's leading 32 bits
    fine = slim.withColumn("bucket", F.floor(F.conv(F.substring("digest", 1, 8), 16, 10).cast("double") / 2.0**32 * buckets).cast("long"))
    counts = fine.groupBy("stratum", "bucket").agg(F.count("*").alias("c"))
    by_bucket = Window.partitionBy("stratum").orderBy("bucket")
    offsets = counts.select(F.col("stratum").alias("s2"), F.col("bucket").alias("b2"), (F.sum("c").over(by_bucket) - F.col("c")).alias("before"), F.sum("c").over(Window.partitionBy("stratum")).alias("n"))
    inside = Window.partitionBy("stratum", "bucket").orderBy("digest", F.col("id").asc_nulls_first(), "crc", "size")
    ranked = fine.withColumn("r", F.row_number().over(inside)).join(offsets, F.col("stratum").eqNullSafe(F.col("s2")) & (F.col("bucket") == F.col("b2")))
    ranked = ranked.select("id", "stratum", "size", "crc", "digest", ((2 * (F.col("before") + F.col("r")) - 1) / (2 * F.col("n"))).alias("fraction"))
    # place in the whole sequence: buckets of the fraction
    placed = cut(ranked.withColumn("bucket", F.least(F.floor(F.col("fraction") * buckets), F.lit(buckets - 1)).cast("long")))
    heights = placed.groupBy("bucket").agg(F.count("*").alias("c"))
    starts = heights.select(F.col("bucket").alias("b2"), (F.sum("c").over(Window.orderBy("bucket")) - F.col("c")).alias("start"))
    order = Window.partitionBy("bucket").orderBy("fraction", F.col("stratum").asc_nulls_first(), "digest", F.col("id").asc_nulls_first(), "crc", "size")
    at = placed.withColumn("r", F.row_number().over(order)).join(starts, F.col("bucket") == F.col("b2")).withColumn("place", F.col("start") + F.col("r") - 1)
    exact_shard = F.expr(f"(place * {shards}L) div {max(total, 1)}L")
    exact_first = F.expr(f"(shard * {max(total, 1)}L + {shards - 1}L) div {shards}L")
    return at.withColumn("shard", exact_shard).select(
        F.col("id").alias(id_col), "size", F.col("crc").alias("text_crc32"), F.lit("rows").alias("law"), F.col("shard").cast("int").alias("shard"), (F.col("place") - exact_first).alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )
