"""Artificial repositories: points in a box as actions, clusters of actions, seed sessions and sessions that follow them cluster by cluster."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import GeneratorParams


def _unit(*columns) -> F.Column:  # a number in [0, 1) from a hash, the same on every partitioning
    return (F.pmod(F.xxhash64(*columns), F.lit(1 << 53)) / F.lit(float(1 << 53))).cast("double")


def _normal(*columns) -> F.Column:
    u = F.greatest(_unit(*columns, F.lit(1)), F.lit(1e-12))
    return F.sqrt(F.lit(-2.0) * F.log(u)) * F.cos(F.lit(2 * np.pi) * _unit(*columns, F.lit(2)))


def actions(spark: SparkSession, g: GeneratorParams) -> DataFrame:
    """action_id, cluster, payload: Gaussian members around uniform centres, kept inside the box of diameter 1."""
    side = 1 / np.sqrt(g.dims)
    n = g.clusters * g.actions_per_cluster
    rows = spark.range(n).select(F.col("id").alias("action_id"), F.pmod("id", F.lit(g.clusters)).alias("cluster"))
    axis = F.sequence(F.lit(1), F.lit(g.dims))
    centre = F.transform(axis, lambda d: _unit(F.col("cluster"), d, F.lit(g.seed), F.lit("centre")) * F.lit(side))
    rows = rows.withColumn("centre", centre)
    point = F.zip_with("centre", axis, lambda c, d: F.greatest(F.lit(0.0), F.least(F.lit(side), c + _normal(F.col("action_id"), d, F.lit(g.seed)) * F.lit(g.cluster_sd))))
    return rows.select("action_id", "cluster", point.alias("payload"))


def sessions(spark: SparkSession, g: GeneratorParams, ids: DataFrame | None = None) -> DataFrame:
    """session_id, pos, action_id, for the numbers from 0 on or for given ids. A seed session draws uniformly; any other repeats the clusters of its seed but for a share of uniform draws. Longer ones start their seed over."""
    seeds = max(1, round(g.sessions * g.seed_share))
    length = lambda s: F.greatest(F.lit(1), F.round(F.lit(g.length_mean) + F.lit(g.length_sd) * _normal(s, F.lit(g.seed), F.lit("length"))).cast("int"))
    rows = spark.range(g.sessions).select(F.col("id").alias("session_id")) if ids is None else ids.select("session_id")
    rows = rows.withColumn("seed_id", F.when(F.col("session_id") < seeds, F.col("session_id")).otherwise(F.pmod(F.xxhash64("session_id", F.lit(g.seed), F.lit("seed")), F.lit(seeds))))
    rows = rows.select("session_id", "seed_id", length(F.col("seed_id")).alias("seed_len"), F.explode(F.sequence(F.lit(1), length(F.col("session_id")))).alias("pos"))
    n = g.clusters * g.actions_per_cluster
    draw = lambda *c: F.pmod(F.xxhash64(*c, F.lit(g.seed)), F.lit(n))
    model = draw(F.col("seed_id"), F.pmod(F.col("pos") - 1, F.col("seed_len")) + 1, F.lit("seed"))
    follow = F.pmod(model, F.lit(g.clusters)) + F.lit(g.clusters) * F.pmod(F.xxhash64("session_id", "pos", F.lit(g.seed), F.lit("member")), F.lit(g.actions_per_cluster))
    free = (F.col("session_id") >= seeds) & (_unit(F.col("session_id"), F.col("pos"), F.lit(g.seed), F.lit("free")) < g.random_share)
    action = F.when(F.col("session_id") < seeds, draw(F.col("session_id"), F.col("pos"), F.lit("seed"))).when(free, draw(F.col("session_id"), F.col("pos"), F.lit("draw"))).otherwise(follow)
    return rows.select("session_id", "pos", action.alias("action_id"))


def repository(spark: SparkSession, g: GeneratorParams) -> DataFrame:
    """The generated sessions in long form with their payloads."""
    return sessions(spark, g).join(actions(spark, g).select("action_id", "payload"), "action_id").select("session_id", "pos", "payload")


def local(g: GeneratorParams):
    """The same kind of repository for one task, from NumPy's generator."""
    from ..functions.metrics import BOX
    from ..operators.local import LocalRepository

    rng = np.random.default_rng(g.seed)
    side = 1 / np.sqrt(g.dims)
    centres = rng.uniform(0, side, size=(g.clusters, g.dims))
    n = g.clusters * g.actions_per_cluster
    seeds = max(1, round(g.sessions * g.seed_share))
    lengths = np.maximum(1, np.rint(rng.normal(g.length_mean, g.length_sd, size=g.sessions)).astype(np.int64))
    table = np.full((g.sessions, int(lengths.max())), -1, dtype=np.int64)
    for s in range(g.sessions):
        m = int(lengths[s])
        row = rng.integers(0, n, size=m)
        if s >= seeds:
            model = table[rng.integers(seeds)]
            model = np.resize(model[model >= 0], m)
            same = model % g.clusters + g.clusters * rng.integers(0, g.actions_per_cluster, size=m)
            row = np.where(rng.random(m) < g.random_share, row, same)
        table[s, :m] = row
    used, table_ids = np.unique(table, return_inverse=True)
    table_ids = table_ids.reshape(table.shape) - int(used[0] == -1)
    used = used[used >= 0]
    points = np.clip(centres[used % g.clusters] + rng.normal(0, g.cluster_sd, size=(len(used), g.dims)), 0, side)
    return LocalRepository(np.where(table < 0, -1, table_ids), lengths, np.arange(g.sessions), list(points), BOX)
