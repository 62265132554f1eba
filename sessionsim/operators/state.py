"""What a search keeps between steps, and cutting of lineage through shared storage."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a session whose executors run on the driver's machine gets one of its own where none is set."""
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    base = spark.conf.get("spark.checkpoint.dir", None) or (held.get() if held.isDefined() else None)
    if base is None:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="checkpoint")
        spark.sparkContext.setCheckpointDir(base)
    return base


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage: write a table into the shared folder of the session and read it back. It is deleted when the driver ends.

    A table rather than a checkpoint, since plans over it start from its true size and can prune its columns.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/cut-{uuid.uuid4()}"
    df.write.parquet(path)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)
    return spark.read.schema(df.schema).parquet(path)


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int, sort: str | None = None) -> None:
    """A table bucketed by its join key, so that joins of tables with the same number of buckets need no exchange."""
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, key).sortBy(sort or key).saveAsTable(table)


def generation(base: str, step: int) -> str:
    return f"{base}/generation={step:06d}"


def commit(vectors: DataFrame, base: str, step: int) -> DataFrame:
    """Write one generation of a vector store and read it back: the next step starts from files, not from a growing plan."""
    vectors.write.mode("overwrite").parquet(generation(base, step))
    return vectors.sparkSession.read.schema(vectors.schema).parquet(generation(base, step))


def overlay(spark: SparkSession, base: DataFrame, delta: DataFrame, *keys: str) -> DataFrame:
    """The store with the rows of a delta in place of its own; only keys of the delta are compared."""
    return base.join(delta.select(*keys), list(keys), "left_anti").unionByName(delta)


def bytes_of(vectors: DataFrame) -> int:
    """Size of the dense state: one double per prefix and one for the empty one, with key and step."""
    row = vectors.agg(F.sum(F.size("vec") * 8 + 24)).first()
    return int(row[0] or 0)
