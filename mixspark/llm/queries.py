"""Queries of this subpackage: each applies one operator with production parameters to its whole table."""

from __future__ import annotations

from mixspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_bpe, decontamination, minhash, neighbours, quality, secrets, sharding, token_counts, tool_calls, toxicity
from .common import table
from .oracles import ORACLES


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every document. Null text: 0 bytes, 0 tokens. Repeated rows and null ids are
    kept, one row each; an empty table gives none; other columns are ignored."""
    return token_counts.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op2_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Calls and results of all conversations, linked. Messages without conversation or turn are orphans; a null prompt is a
    type error; repeated turns are `repeated` or `ambiguous`; an empty table gives no rows; other columns are ignored."""
    messages = table(spark, sf_dir, "conversations")
    calls, results = tool_calls.exchanges(messages)
    more_calls, more_results = tool_calls.parse_messages(messages)
    return tool_calls.link(calls.unionByName(more_calls), results.unionByName(more_results), (tool_calls.REPLY,)).withColumn("errors", F.concat_ws(",", "errors"))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, item_id, n_matched, n_windows, coverage, substituted for each hit. Null and empty texts and null ids have none;
    rows that repeat an id are one document; equal items are each reported; an empty table on either side gives no rows."""
    return decontamination.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op4_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for every document. Null text is empty: no ids, hashes of nothing.
    Repeated rows and null ids are kept, one row each; an empty table gives none; other columns are ignored."""
    return byte_bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), pattern=_tokenizer_assets.PATTERN)


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans for every document. Null text is empty: no spans, hash of nothing.
    Repeated rows and null ids are kept, one row each; an empty table gives none; other columns are ignored."""
    return secrets.secret_digest(table(spark, sf_dir, "documents"))


def op6_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every document. Null, empty and blank texts stand alone with 0 shingles. Rows
    that repeat an id are one document in several rows; null ids have component null and are kept; an empty table gives no rows."""
    return minhash.near_duplicates(table(spark, sf_dir, "documents"), minhash.Params(width=2))


def op7_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """query_id, rank, vec_id, score. Null, zero, non-finite vectors, those of an uncommon length and null ids take no part; ties
    go to the smaller id; rows that repeat an id are candidates each, and ask once; an empty table gives no rows."""
    return neighbours.nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, 20)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, p_<category>, toxic for every document. Null and empty texts have no words; null ids are scored, too; repeated rows
    are scored alike; without labels of both classes nothing is toxic; an empty table gives no rows; other columns are ignored."""
    docs = table(spark, sf_dir, "documents")
    return toxicity.scores(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, size, text_crc32, law (rows), shard, slot, grown_shard for every document. Null text: size 8, checksum 0. Null
    sources are a source; repeated rows get slots of their own; an empty table gives no rows; other columns are ignored."""
    return sharding.interleaved_shards(table(spark, sf_dir, "documents"), 24)


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted for every document. Null text is empty text and scored; null ids aren't held out;
    repeated rows are scored alike; without labels of both classes every score is 0.3; an empty table gives no rows."""
    docs = table(spark, sf_dir, "documents")
    return quality.scores(docs, quality.train(docs, table(spark, sf_dir, "labels")))


QUERIES = {f.__name__: f for f in (op1_token_counts, op2_tool_calls, op3_decontamination, op4_byte_bpe, op5_secrets, op6_minhash, op7_neighbours, op8_toxicity, op9_sharding, op10_quality)}


__all__ = ["ORACLES", "QUERIES"]
