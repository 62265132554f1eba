"""Ranges of the search forest: no end of a range limits what a query meets."""

import pytest
from pyspark.sql import functions as F

from sessionsim.llm import forest


def rows(found):
    return sorted((r.query_id, r["rank"], r.vec_id, round(r.score, 12)) for r in found.collect())


def test_ends_of_ranges_change_nothing(spark, small):
    df = spark.read.parquet(f"{small}/embeddings.parquet")
    whole, parts = (rows(forest.nearest(df, F.col("vec_id") % 50 == 0, k=5, trees=6, rows=most)) for most in (20_000, 25))
    assert whole == parts and len(parts) == 50
    true = {(r.query_id, r.vec_id) for r in forest.nearest_exact(df, F.col("vec_id") % 50 == 0, k=5).collect()}
    assert len(true & {(q, v) for q, _, v, _ in parts}) >= 0.9 * len(true)


def test_every_query_has_its_k(spark, small):
    df = spark.read.parquet(f"{small}/embeddings.parquet")
    got = rows(forest.nearest(df, F.col("vec_id") % 50 == 0, k=5, trees=2, recall=0.001))
    assert [(q, n) for q, n, _, _ in got] == [(q, n) for q in range(0, 500, 50) for n in range(1, 6)]


@pytest.mark.parametrize("rows_a_range", [1, 10])
def test_ranges_of_equal_vectors(spark, rows_a_range):
    df = spark.createDataFrame([(i, [1.0, float(i % 3), float(i % 2)]) for i in range(60)], "vec_id bigint, embedding array<double>")
    got = rows(forest.nearest(df, F.col("vec_id") % 20 == 0, k=5, trees=3, rows=rows_a_range))
    assert got == rows(forest.nearest_exact(df, F.col("vec_id") % 20 == 0, k=5))
