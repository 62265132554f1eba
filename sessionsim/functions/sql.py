"""The measure for SQL users: scores, traces, prefixes and merged answers as registered functions over arrays of strings."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..config import ProblemParams
from . import kernels
from .metrics import ActionMetric, LetterCase


def register(spark: SparkSession, metric: ActionMetric | None = None, params: ProblemParams = ProblemParams()) -> None:
    """align_score(left, right), align_trace(left, right), prefixes_of(session), topk_merge(session, prefix_len, score)."""
    metric = metric or LetterCase()

    @pandas_udf("double")
    def align_score(left: pd.Series, right: pd.Series) -> pd.Series:
        out = []
        for a, b in zip(left, right, strict=True):
            vector = np.zeros((1, len(b) + 1))
            for action in a:
                vector = kernels.step(vector, 1 - metric.block([action], list(b)), params)
            out.append(float(vector[0, -1]))
        return pd.Series(out)

    @udtf(returnType="i int, j int, move string")
    class AlignTrace:
        def eval(self, left: list, right: list) -> Iterator[tuple]:
            yield from kernels.trace(1 - metric.block(list(left), list(right)), params)

    @udtf(returnType="prefix_len int, prefix array<string>")
    class PrefixesOf:
        def eval(self, session: list) -> Iterator[tuple]:
            for n in range(1, len(session) + 1):
                yield n, list(session[:n])

    @pandas_udf("array<string>")
    def topk_merge(session: pd.Series, prefix_len: pd.Series, score: pd.Series) -> list:
        best = kernels.top_rows(score.to_numpy(), session.to_numpy(), prefix_len.to_numpy(), params.k)
        return [f"{session.iloc[i]}:{prefix_len.iloc[i]}" for i in best]

    spark.udf.register("align_score", align_score)
    spark.udtf.register("align_trace", AlignTrace)
    spark.udtf.register("prefixes_of", PrefixesOf)
    spark.udf.register("topk_merge", topk_merge)


TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """The given tables and the repositories made from them as views; a repository is named repo_<name>."""
    from ..sources.repositories import REPOSITORIES, read

    for name in TABLES:
        read(spark, sf_dir, name).createOrReplaceTempView(name)
    for name, spec in REPOSITORIES.items():
        spec.long(spark, sf_dir).createOrReplaceTempView(f"repo_{name}")
