"""Connected components of an edge table, and of rows that meet in buckets, on executors."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tablesolve.llm._session import cut, release

#: Rounds with the best connected member as pivot before what is left is compared in full.
ROUNDS = 3


def components(edges: DataFrame, spark: SparkSession) -> DataFrame:
    """id and label (the smallest id of its component) for every vertex of the edges (a, b).

    Each round every vertex points to its smallest neighbour, pointers are followed once
    more, and the edges between what they point to are the next round's; no vertex's
    neighbours are ever gathered. An empty edge table gives no rows.
    """
    edges = cut(edges.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), spark)
    labels = None
    while True:
        both = edges.union(edges.select("b", "a"))
        near = both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("n")).select("id", F.least("id", "n").alias("up"))
        jump = near.select(F.col("id").alias("up"), F.col("up").alias("label"))
        point = cut(near.join(jump, "up").select("id", "label"), spark)
        ends = [point.select(F.col("id").alias(c), F.col("label").alias(f"{c}_top")) for c in "ab"]
        left = edges.join(ends[0], "a").join(ends[1], "b").filter("a_top <> b_top")
        left = cut(left.select(F.least("a_top", "b_top").alias("a"), F.greatest("a_top", "b_top").alias("b")).distinct(), spark)
        if labels is None:
            labels = point
        else:
            older, labels = labels, cut(_follow(labels, point), spark)
            release(spark, older, point)
        release(spark, edges)
        edges = left
        if edges.isEmpty():
            return labels


def _follow(labels: DataFrame, point: DataFrame) -> DataFrame:
    out = labels.join(point.select(F.col("id").alias("label"), F.col("label").alias("top")), "label", "left")
    return out.select("id", F.coalesce("top", "label").alias("label"))


def resolve(
    member: DataFrame,
    edges: DataFrame,
    verify: Callable[[DataFrame], DataFrame],
    spark: SparkSession,
    tried: DataFrame | None = None,
    carry: tuple[str, ...] = (),
    sieve: Column | None = None,
    rounds: int = ROUNDS,
) -> DataFrame:
    """Labels of the components of all links between members of a bucket.

    member: key, id and columns to carry for each row of a bucket; edges: links that are known;
    tried: pairs that were compared. Buckets with more than one component are compared with their
    best connected member, in some rounds, and then in full, but for pairs of one component. sieve, a
    condition on the carried columns as a_x and b_x, drops pairs before they are written anywhere;
    verify gets what is left, as distinct pairs a < b.
    """
    labels, older = components(edges, spark), None
    for k in range(rounds + 1):
        named = cut(split_buckets(member, labels), spark)
        release(spark, older)
        older = named
        if named.isEmpty():
            break
        member = named.drop("label")
        more = all_pairs(named, tried, carry, sieve) if k == rounds else pivot_pairs(named, edges, tried, carry, sieve)
        more = cut(more.select("a", "b").dropDuplicates(["a", "b"]), spark)
        if more.isEmpty():
            continue
        tried = more if tried is None else tried.union(more)
        found = verify(more)
        if not found.isEmpty():
            edges = edges.union(found)
            release(spark, labels)
            labels = components(edges, spark)
    release(spark, older)
    return labels


def split_buckets(member: DataFrame, labels: DataFrame) -> DataFrame:
    """Rows, with their labels, of the buckets that hold more than one component."""
    named = member.join(labels, "id", "left").withColumn("label", F.coalesce("label", "id"))
    split = named.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo <> hi").select("key")
    return named.join(split, "key")


def _apart(left: DataFrame, right: DataFrame, carry: tuple[str, ...], once: bool, sieve: Column | None) -> DataFrame:
    sides = [t.select("key", F.col("id").alias(c), F.col("label").alias(f"{c}_label"), *(F.col(x).alias(f"{c}_{x}") for x in carry)) for t, c in ((left, "a"), (right, "b"))]
    pairs = sides[0].join(sides[1], "key").filter("a_label <> b_label")
    pairs = pairs.filter("a < b") if once else pairs
    pairs = pairs if sieve is None else pairs.filter(sieve)
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def pivot_pairs(named: DataFrame, edges: DataFrame, tried: DataFrame | None, carry: tuple[str, ...] = (), sieve: Column | None = None) -> DataFrame:
    """Each key's best connected member with those of other components, as far as they were not compared."""
    degree = edges.union(edges.select("b", "a")).groupBy(F.col("a").alias("id")).agg(F.count(F.lit(1)).alias("degree"))
    ranked = named.join(degree, "id", "left").withColumn("degree", -F.coalesce("degree", F.lit(0)))
    pivot = ranked.groupBy("key").agg(F.min(F.struct("degree", "id", "label", *carry)).alias("top")).select("key", "top.id", "top.label", *(f"top.{c}" for c in carry))
    pairs = _apart(pivot, named, carry, False, sieve)
    return pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti")


def all_pairs(named: DataFrame, tried: DataFrame | None, carry: tuple[str, ...], sieve: Column | None) -> DataFrame:
    """All pairs that share a key, lie in different components and were not compared; none is kept that the sieve drops."""
    pairs = _apart(named, named, carry, True, sieve)
    return pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti")
