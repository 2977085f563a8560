"""Relational operators that Spark lacks, as compositions of DataFrame operations."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


#: Rows of one key that a join meets as one array, about.
PACK = 1024


def packed(df: DataFrame, key: str, value: str) -> DataFrame:
    """key_, once for about every PACK of its rows, with these rows' values as the array values_; null keys and values are left out.

    A join on the key then looks up few rows and reads the values one behind the other. Rows are dealt
    to the arrays by their hash, so that a key of very many rows is gathered by many tasks.
    """
    rows = df.select(F.col(key).alias("key_"), F.col(value).alias("value_")).dropna()
    sizes = rows.groupBy("key_").agg(F.ceil(F.count(F.lit(1)) / PACK).alias("packs_"))
    dealt = rows.join(sizes, "key_").withColumn("pack_", F.pmod(F.xxhash64("value_"), "packs_"))
    return dealt.groupBy("key_", "pack_").agg(F.collect_list("value_").alias("values_")).drop("pack_")


def split_or_join(left: DataFrame, right: DataFrame, conditions: Sequence[tuple[str, str]], ids: Sequence[str]) -> DataFrame:
    """A join on ``l1 = r1 or l2 = r2 ...`` as a union of equi joins, deduplicated on row ids.

    A disjunction has no hash or merge join; each branch here does. ids, one of each side, identify a
    pair of rows. A branch leaves out what an earlier one has, so that only pairs of ids that are not
    unique in their tables are deduplicated. A right side of an id and a key has its ids without a
    second row met as arrays.
    """

    (left_id, right_id), columns = ids, [*left.columns, *right.columns]

    def union(left: DataFrame, right: DataFrame, unique: bool = False) -> DataFrame:
        out, seen = None, F.lit(False)
        for a, b in conditions:
            if unique and b != right_id and set(right.columns) == {b, right_id}:
                part = left.join(packed(right, b, right_id), F.col(a) == F.col("key_"))
                part = part.select(*left.columns, F.col("key_").alias(b), F.explode("values_").alias(right_id)).select(*columns)
            else:
                part = left.join(right, F.col(a) == F.col(b))
            part = part.filter(~seen)
            seen = seen | F.coalesce(F.col(a) == F.col(b), F.lit(False))
            out = part if out is None else out.union(part)
        return out

    def counted(df: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
        rows = df.withColumn("copies_", F.count(F.lit(1)).over(Window.partitionBy(key)))
        alone = (F.col("copies_") == 1) & F.col(key).isNotNull()
        return rows.filter(alone).drop("copies_"), rows.filter(~alone).drop("copies_")

    # dealt by number, as a row of the left costs as many pairs as it has, which adaptive execution does not see
    spark = left.sparkSession
    parts = 4 * max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    (one, more), (other, others) = counted(left.repartition(parts, left_id), left_id), counted(right, right_id)
    again = union(more, right).union(union(one, others)).dropDuplicates([left_id, right_id])
    return union(one, other, unique=True).union(again).select(*columns)


def range_join(points: DataFrame, spans: DataFrame, point: str, start: str, stop: str, width: int, on: Sequence[str] = ()) -> DataFrame:
    """Points with the half-open spans that hold them, as an equi join on buckets of the axis.

    A span is repeated for each bucket it touches; the exact condition follows the join, so
    the bucket width only changes the cost.
    """
    bucket = "bucket_"
    left = points.withColumn(bucket, F.floor(F.col(point) / width))
    last = F.greatest(F.floor((F.col(stop) - 1) / width), F.floor(F.col(start) / width))
    right = spans.withColumn(bucket, F.explode(F.sequence(F.floor(F.col(start) / width), last)))
    return left.join(right, [*on, bucket]).filter((F.col(point) >= F.col(start)) & (F.col(point) < F.col(stop))).drop(bucket)


def asof_join(left: DataFrame, right: DataFrame, on: str, time: str, value: str, tie: str) -> DataFrame:
    """Each left row with the value of the latest right row of its key at or before its time.

    One union and one window for each key: a single shuffle. tie orders right rows of one time.
    """
    cols = [c for c in left.columns if c not in (on, time)]
    a = left.select(on, time, F.lit(1).alias("side_"), F.lit(None).cast(right.schema[value].dataType).alias("v_"), F.lit(None).cast("long").alias("tie_"), F.struct(*cols).alias("row_"))
    none = F.lit(None).cast(a.schema["row_"].dataType)
    b = right.select(on, time, F.lit(0).alias("side_"), F.col(value).alias("v_"), F.col(tie).cast("long").alias("tie_"), none.alias("row_"))
    order = Window.partitionBy(on).orderBy(time, "side_", "tie_").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("v_", F.last("v_", ignorenulls=True).over(order))
    return both.filter("side_ = 1").select(on, time, "row_.*", F.col("v_").alias(value))


def top_per_group(df: DataFrame, group: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark turns the rank filter into a per-partition limit first."""
    w = Window.partitionBy(*group).orderBy(*order)
    return df.withColumn("rank_", F.row_number().over(w)).filter(F.col("rank_") <= k).drop("rank_")


def salted_sum(df: DataFrame, keys: Sequence[str], sums: Sequence[str], salts: int) -> DataFrame:
    """A grouped sum in two steps, so that a key with a large share of the rows is summed by many tasks."""
    salted = df.withColumn("salt_", F.pmod(F.xxhash64(*df.columns), F.lit(salts)))
    part = salted.groupBy(*keys, "salt_").agg(*(F.sum(c).alias(c) for c in sums))
    return part.groupBy(*keys).agg(*(F.sum(c).alias(c) for c in sums))


def stratified_cells(nodes: DataFrame, strata: str, order: str, cells: int) -> DataFrame:
    """Nodes dealt round robin within each stratum, so that cells have alike compositions."""
    w = Window.partitionBy(strata).orderBy(order)
    return nodes.withColumn("cell_id", ((F.row_number().over(w) - 1) % cells).cast("long"))


def batches(tasks: DataFrame, cell: str, order: Sequence[Column], size: int) -> DataFrame:
    """Numbers the batches of each cell, size tasks each, in the given order."""
    w = Window.partitionBy(cell).orderBy(*order)
    return tasks.withColumn("batch_id", F.floor((F.row_number().over(w) - 1) / size).cast("long"))


def ecdf(df: DataFrame, value: str) -> DataFrame:
    """Share of rows at or below each distinct value, from one aggregate and a window over its rows."""
    counts = df.groupBy(value).agg(F.count(F.lit(1)).alias("n_"))
    total = counts.agg(F.sum("n_").alias("all_"))
    below = F.sum("n_").over(Window.orderBy(value).rowsBetween(Window.unboundedPreceding, 0))
    return counts.crossJoin(F.broadcast(total)).select(value, (below * 1_000_000 / F.col("all_")).cast("long").alias("ppm"))
