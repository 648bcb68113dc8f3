"""A corpus pipeline over the documents table: each stage calls one training-data operator on what the one before it kept.

toxicity: documents the classifier chain rejects go. near_duplicates: of each group of near copies (five-word shingles,
similarity 0.8) the smallest id stays. decontamination: documents that hold a benchmark item go. secrets: found spans are
replaced by their kind, the documents stay and n_chars follows. tokens: byte-level BPE ids, their count and digests.

Every stage's result is written as Parquet to the shared checkpoint folder and read again as the next one's documents.
"""

from __future__ import annotations

import uuid

from mixspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from mixspark.llm import byte_bpe, decontamination, minhash, secrets, toxicity
from mixspark.llm.common import find_package, remove, shared_folder, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose last probability reaches 0.5 go. Null and empty texts stay; rows and columns are otherwise as they were;
    without labels of both classes all rows stay."""
    find_package(spark)
    return toxicity.drop_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component the rows of the smallest id stay. Null, empty and blank texts and null ids stand alone and stay; rows that
    repeat a kept id all stay."""
    find_package(spark)
    return minhash.keep_one(docs, minhash.Params(width=5))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a hit go, with all rows of their id. Null and empty texts and null ids stay; an empty benchmark drops nothing."""
    return decontamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows stay; spans are replaced by their kind in brackets and n_chars follows. Null and empty texts stay as they are."""
    find_package(spark)
    return secrets.redact(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for every row. Null text is empty text; repeated rows and null ids are kept."""
    find_package(spark)
    return byte_bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), pattern=_tokenizer_assets.PATTERN)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("secrets", redact_secrets),
    ("tokens", encode),
]

#: No SQL: the classifier chain is learned and BPE has no SQL form. The tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir; an empty table gives no rows. A stage's folder goes once the next one is written."""
    docs, place, last = table(spark, sf_dir, "documents"), f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}", None
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{place}/{name}")
        docs = spark.read.parquet(f"{place}/{name}")
        if last:
            remove(spark, f"{place}/{last}")
        last = name
    return docs
