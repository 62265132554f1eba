"""The canonical answer: by score (rounded to nine places) descending, then session, then prefix length."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def order() -> list[Column]:
    return [F.desc(F.round("score", 9)), F.asc("session_id"), F.asc("prefix_len")]


def take(scored: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    """The best k rows with their rank, for each value of `by`; per-key limits run before the exchange."""
    if not by:
        scored = scored.orderBy(*order()).limit(k)
        return scored.withColumn("rank", F.row_number().over(Window.orderBy(*order())))
    return scored.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order()))).where(F.col("rank") <= k)


def rounded(answer: DataFrame) -> DataFrame:
    """The answer as it is compared with an oracle."""
    return answer.select("t", F.col("rank").cast("int").alias("rank"), "session_id", F.col("prefix_len").cast("int").alias("prefix_len"), F.round(F.col("score") + F.lit(1e-9), 6).alias("score"))


def exploded(vectors: DataFrame, *keys: str) -> DataFrame:
    """Every prefix of vectors (session_id, vec) with its score; cut the lineage of `vec` before."""
    rows = vectors.select(*keys, "session_id", F.posexplode("vec").alias("prefix_len", "score"))
    return rows.where("prefix_len > 0")
