"""What the operators need from a session: shared storage, partition counts, bounded broadcasts."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

#: A table is broadcast or gathered by the driver only below so many rows.
BROADCAST_ROWS = 200_000


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder, which all executors share.

    A folder of this machine is used only where none is set and Spark runs in this one process.
    """
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        shared = context.getConf().get("spark.checkpoint.dir")
        if shared is None:
            if not context.master.startswith("local[") and context.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            shared = tempfile.mkdtemp(prefix="checkpoint-")
        context.setCheckpointDir(shared)
    return context.getCheckpointDir()


def _path(spark: SparkSession, name: str):
    path = spark._jvm.org.apache.hadoop.fs.Path(name)
    return path, path.getFileSystem(spark._jsc.hadoopConfiguration())


def _written(df: DataFrame, spark: SparkSession, *by: str) -> str:
    folder = f"{shared_folder(spark)}/cut-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").partitionBy(*by).parquet(folder)
    path, files = _path(spark, folder)
    files.deleteOnExit(path)
    return folder


def _table(spark: SparkSession, schema: StructType, folder: str) -> DataFrame:
    path, files = _path(spark, folder)
    if not files.exists(path):  # no row went there
        return spark.createDataFrame([], schema)
    out = spark.read.schema(schema).parquet(folder)
    out._folder = folder
    return out


def cut(df: DataFrame, spark: SparkSession) -> DataFrame:
    """The same rows, written as a table to the shared folder; a later failure restarts from there.

    The table goes when it is released, or else when the driver ends.
    """
    return _table(spark, df.schema, _written(df, spark))


def cut_apart(df: DataFrame, by: str, values: Iterable[int], spark: SparkSession) -> list[DataFrame]:
    """``cut`` with a table for each value of a column, written in one pass; each can be released by itself."""
    folder = _written(df, spark, by)
    schema = StructType([f for f in df.schema if f.name != by])
    return [_table(spark, schema, f"{folder}/{by}={x}") for x in values]


def release(spark: SparkSession, *frames: DataFrame | None) -> None:
    """Deletes tables that ``cut`` wrote and nothing reads any more, and lets Spark drop the shuffles behind them."""
    for df in frames:
        if folder := getattr(df, "_folder", None):
            path, files = _path(spark, folder)
            files.delete(path, True)
    gc.collect()
    spark._jvm.System.gc()


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
