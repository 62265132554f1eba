"""Helpers shared by the corpus operators: input projection, lineage cuts, Arrow kernels."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType, _parse_datatype_string


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; Spark's own reader resolves the path, whatever store it lies in."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def named(df: DataFrame, **columns: str) -> DataFrame:
    """Exactly these columns under these names; whatever else the input carries is left behind, so that no name clashes."""
    return df.select(*[F.col(f"`{source}`").alias(target) for target, source in columns.items()])


def keyed_texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id and text (null as empty). An id that needs no cast or new name is taken as it is, so that exchanges of this table are alike and can be reused."""
    key = F.col(f"`{id_col}`")
    if docs.schema[id_col].dataType.typeName() != "long":
        key = key.cast("bigint").alias("doc_id")
    return docs.select(key if id_col == "doc_id" else key.alias("doc_id"), text_of(f"`{text_col}`").alias("text"))


def text_of(column: str = "text") -> Column:
    """A text column in which null counts as empty."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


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


def gone_with(spark: SparkSession, path: str) -> None:
    """A path that goes when the driver ends."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage: write a table into the shared folder of the session and read it back. It is deleted when the driver ends.

    A table rather than a checkpoint, since plans over it start from its true size and can prune its columns.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/cut-{uuid.uuid4()}"
    df.write.parquet(path)
    gone_with(spark, path)
    return spark.read.schema(df.schema).parquet(path)


def sliced(batches: Iterator[pa.RecordBatch], rows: int = 1_000) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most so many, which bounds what a kernel holds as Python objects at once."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def through_arrow(df: DataFrame, kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[dict]], schema: str | StructType, rows: int = 1_000) -> DataFrame:
    """`mapInArrow` for kernels that yield column dictionaries; the Arrow schema follows from the Spark schema."""
    spark_schema = _parse_datatype_string(schema) if isinstance(schema, str) else schema
    arrow_schema = to_arrow_schema(spark_schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns in kernel(sliced(batches, rows)):
            yield pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) for f in arrow_schema], schema=arrow_schema)

    return df.mapInArrow(run, spark_schema)
