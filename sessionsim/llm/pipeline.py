"""A corpus pipeline over `documents`: quality classifier, exact dedup, near-dedup, substring dedup, packing.

Every stage takes (spark, docs, sf_dir) and works on all rows that the stage before has kept; its result is written as Parquet and read again as the next
one's `docs`. All but the last return the columns of `documents`. No stage is expressible in SQL as a whole (the classifier is a fitted model), so
ORACLE_SQL is None and tests/llm compare each stage with a brute-force version.

Defined cases: a null text counts as empty and comes back so from exact dedup on; of rows given twice exact dedup keeps one; a row without an id is kept by the first
stages (unless an equal text with an id stays in its place), loses no words and is packed; empty texts are one text for exact dedup, and no near duplicates of
anything; no stage cuts a text short; an empty table gives empty results; further columns are carried to the last stage.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import cotrain, exact, lines, near, packing
from .common import gone_with, shared_folder

ORACLE_SQL: str | None = None


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop what the co-trained classifier rejects."""
    return cotrain.keep_good(docs, cotrain.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def distinct_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the smallest id stays."""
    return exact.keep_first(docs)


def distinct_contents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near duplicates the document with the smallest id stays."""
    kept = near.near_duplicates(docs).where("kept AND doc_id IS NOT NULL").select("doc_id").distinct()
    return docs.join(kept, "doc_id", "left_semi").unionByName(docs.where("doc_id IS NULL"))


def distinct_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines and passages that an earlier document has are taken out of the text."""
    return lines.without_repeats(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Training windows of 2048 tokens."""
    from sessionsim import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), window=2048, end_id=1)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", good_quality),
    ("exact dedup", distinct_texts),
    ("near-dedup", distinct_contents),
    ("substring dedup", distinct_passages),
    ("packing", packed),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; what lies between two of them is a Parquet table in the session's shared folder."""
    base = f"{shared_folder(spark)}/pipeline-{uuid.uuid4()}"
    gone_with(spark, base)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES) - 1:
            docs.write.parquet(f"{base}/{number}")
            docs = spark.read.parquet(f"{base}/{number}")
    return docs
