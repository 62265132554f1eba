"""A data source that makes artificial sessions: spark.read.format("sessions").option("sessions", 1000).load()."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "session_id bigint, pos int, action_id bigint"


class SessionSource(DataSource):
    """Sessions of uniform actions; each partition makes its own, from a seed of its own."""

    @classmethod
    def name(cls) -> str:
        return "sessions"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: object) -> DataSourceReader:
        return SessionReader(self.options)


class SessionReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.sessions, self.actions = int(options.get("sessions", 100)), int(options.get("actions", 1000))
        self.mean, self.sd, self.seed = float(options.get("length", 16)), float(options.get("sd", 3)), int(options.get("seed", 42))
        self.parts = int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for session in range(partition.value, self.sessions, self.parts):
            rng = np.random.default_rng([self.seed, session])
            for pos in range(1, max(1, round(rng.normal(self.mean, self.sd))) + 1):
                yield session, pos, int(rng.integers(self.actions))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SessionSource)
