"""Reading state and writing decisions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """A table of Parquet, ORC, CSV or JSON files; text formats need a schema, so that nothing is inferred by a scan."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**({"header": True} if kind == "csv" else {}) | options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, key: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A database table in parts of its key's range."""
    return spark.read.jdbc(url, table, column=key, lowerBound=low, upperBound=high, numPartitions=parts, properties=options)


def write(df: DataFrame, path: str, kind: str = "parquet", by: str | None = None, mode: str = "overwrite") -> None:
    """Writes a table, in folders by a column of few values if one is named."""
    out = df.write.format(kind).mode(mode).options(**({"header": True} if kind == "csv" else {}))
    (out.partitionBy(by) if by else out).save(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int, sort: str | None = None) -> None:
    """A table whose joins on the key with equal buckets need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(sort or key).saveAsTable(name)


def overwrite_batches(df: DataFrame, path: str, batch: str = "batch_id") -> None:
    """Replaces the partitions of the batches in df and no others, so that a repeated write changes nothing."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(batch).parquet(path)
