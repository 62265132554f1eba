"""Exact duplicates by a 128-bit content hash with byte comparison, in DataFrame functions only.

Defined cases: a null text counts as empty; a null id takes part in its group but stays only when the whole group has none;
a row given twice counts twice and both copies carry the id that stays; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import named, text_of


def content_hash(text: Column) -> Column:
    """128 bits of the UTF-8 bytes."""
    return F.unhex(F.md5(text))


def exact_dedup(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    keep: str = "smallest",
    normalise: Callable[[Column], Column] | None = None,
    hash_of: Callable[[Column], Column] = content_hash,
) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256.

    Groups form on (hash, text): the exchange and the hash table compare the bytes themselves after the hash, so a collision of
    the hash splits into its texts. Aggregation before the exchange leaves one row per text and task, so a text that fills
    a third of the table costs no more than any other. The way back to the rows carries digests only.
    """
    if keep not in ("smallest", "largest"):
        raise ValueError("keep is 'smallest' or 'largest'")
    text = text_of() if normalise is None else normalise(text_of())
    keyed = named(docs, doc_id=id_col, text=text_col).select("doc_id", text.alias("text")).withColumn("h", hash_of(F.col("text")))
    best = F.min("doc_id") if keep == "smallest" else F.max("doc_id")
    groups = keyed.groupBy("h", "text").agg(best.alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    verified = groups.select("h", F.sha2("text", 256).alias("text_sha256"), "keep_id", "group_size")
    light = keyed.select("doc_id", "h", F.sha2("text", 256).alias("text_sha256"))
    return light.join(verified, ["h", "text_sha256"]).select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", hash_of: Callable[[Column], Column] = content_hash) -> DataFrame:
    """One row per distinct text, that of the smallest id, with all its columns; a null text comes back empty. Grouped as in `exact_dedup`."""
    # the given columns travel inside one struct, so none of their names can clash
    row, key = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != text_col]).alias("row"), F.col(f"`{id_col}`")
    keyed = docs.select(text_of(f"`{text_col}`").alias("text"), row, F.struct(key.isNull(), key).alias("rank")).withColumn("h", hash_of(F.col("text")))
    first = keyed.groupBy("h", "text").agg(F.min_by("row", "rank").alias("row"))
    return first.select(*[F.col("text").alias(c) if c == text_col else F.col(f"row.`{c}`") for c in docs.columns])
