"""Exact deduplication with heavy digests split off.

A Misra-Gries summary of each partition, merged in a tree, names every digest that
may hold more than 1/slots of all rows. The winners of those digests are verified by an
exact aggregate and joined to the rows by broadcast (at most ``slots`` rows); all
other digests are shuffled as usual, and none of them is large.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tablesolve.llm._session import cut

#: Counters of a summary: digests with over 1/(SLOTS + 1) of the rows are always found.
SLOTS = 256
_MERGE = 64


def normalised(text: Column) -> Column:
    """Text without the characters space and 09 to 0D; null counts as empty."""
    out = F.coalesce(text, F.lit(""))
    for code in (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D):
        out = F.replace(out, F.lit(chr(code)), F.lit(""))
    return out


def _summary(slots: int):
    def shrink(counts: dict, slots: int) -> dict:
        if len(counts) <= slots:
            return counts
        least = sorted(counts.values(), reverse=True)[slots]
        return {k: n - least for k, n in counts.items() if n > least}

    def run(batches):
        counts: dict = {}
        for batch in batches:
            weights = batch.column("weight").to_pylist()
            for digest, n in zip(batch.column("digest").to_pylist(), weights, strict=True):
                counts[digest] = counts.get(digest, 0) + n
                if len(counts) > 8 * slots:
                    counts = shrink(counts, slots)
        counts = shrink(counts, slots)
        yield pa.RecordBatch.from_pydict({"digest": pa.array(counts.keys(), pa.binary()), "weight": pa.array(counts.values(), pa.int64())})

    return run


def heavy_candidates(digests: DataFrame, slots: int = SLOTS) -> DataFrame:
    """Every digest of more than 1/(slots + 1) of the rows, and perhaps others: at most slots rows.

    digests has a binary column digest. Summaries of partitions are merged in groups of 64,
    so that no task reads more than 64 * slots counters.
    """
    one = digests.select("digest", F.lit(1).cast("long").alias("weight"))
    out = one.mapInArrow(_summary(slots), "digest binary, weight long")
    parts = max(1, digests.rdd.getNumPartitions())
    while parts > 1:
        parts = -(-parts // _MERGE)
        # a summary's own partition decides where it goes, not its digests: merging needs whole summaries
        out = out.withColumn("part", F.spark_partition_id() % parts).repartition(parts, "part").drop("part")
        out = out.mapInArrow(_summary(slots), "digest binary, weight long")
    return out


def exact_groups(docs: DataFrame, spark: SparkSession, slots: int = SLOTS) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Documents are equal when their normalised texts are; the longest original text stays,
    then the smallest doc_id. A null text is an empty one; an empty table gives no rows;
    further columns are ignored.
    """
    rows = docs.select(
        "doc_id",
        F.char_length(F.coalesce("text", F.lit(""))).cast("long").alias("size"),
        F.unhex(F.sha2(normalised(F.col("text")).cast("binary"), 256)).alias("digest"),
    )
    rows = cut(rows, spark)
    named = [bytes(r.digest) for r in heavy_candidates(rows, slots).select("digest").collect()]
    best = [
        F.count(F.lit(1)).alias("group_size"),
        F.min(F.struct((-F.col("size")).alias("size"), "doc_id"))["doc_id"].alias("keep_id"),
    ]
    table = spark.createDataFrame([(d,) for d in named], "digest binary")
    heavy = rows.join(F.broadcast(table), "digest")
    winners = heavy.groupBy("digest").agg(*best)
    light = rows.join(F.broadcast(table), "digest", "left_anti")
    by = Window.partitionBy("digest")
    out = [
        rows.join(F.broadcast(winners), "digest"),
        light.withColumns(
            {
                "group_size": F.count(F.lit(1)).over(by),
                "keep_id": F.min(F.struct((-F.col("size")).alias("size"), "doc_id")).over(by)["doc_id"],
            }
        ).select("digest", "doc_id", "size", "group_size", "keep_id"),
    ]
    return (
        out[0]
        .unionByName(out[1])
        .select("doc_id", "keep_id", "group_size", (F.col("doc_id") == F.col("keep_id")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))
    )


def deduplicate(docs: DataFrame, spark: SparkSession) -> DataFrame:
    """The documents that stay, with all their columns."""
    stay = exact_groups(docs, spark).filter("kept").select("doc_id")
    return docs.join(stay, "doc_id", "left_semi")


ORACLE = """
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS size,
         sha256(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g')) AS text_sha256
  FROM documents)
SELECT doc_id,
       first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY size DESC, doc_id) AS keep_id,
       count(*) OVER (PARTITION BY text_sha256) AS group_size,
       doc_id = first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY size DESC, doc_id) AS kept,
       text_sha256
FROM n
"""
