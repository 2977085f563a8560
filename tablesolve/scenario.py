"""State views of the cluster scenarios over the given tables.

Each view is a DataFrame expression; ``SQL`` states the same views for engines that check them.
Every number is a long. h scales node capacities: 1 for audits of the current binding, 3 for
placement.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Sort key that keeps the first line's supplier or part in its low digits.
_FIRST = 1_000_000_000


class State:
    """Lazily built views of one directory of tables."""

    def __init__(self, spark: SparkSession, sf_dir: str, h: int = 1):
        self.spark, self.dir, self.h = spark, sf_dir, h

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.dir}/{name}.parquet")

    def nodes(self) -> DataFrame:
        """One row per supplier: capacities, zone (nation), domain (region) and conditions."""
        key = F.col("s_suppkey")
        nation = self.table("nation").select("n_nationkey", "n_regionkey")
        rows = self.table("supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
        return rows.select(
            key.alias("node_id"),
            F.col("s_nationkey").cast("long").alias("zone"),
            F.col("n_regionkey").cast("long").alias("domain"),
            ((64 + 32 * (key % 4)) * 50 * self.h).alias("cpu_cap"),
            ((2000 + 1000 * (key % 3)) * 5 * self.h).alias("mem_cap"),
            (60 + 10 * (key % 3)).alias("task_cap"),
            (F.col("s_acctbal") < 0).alias("unschedulable"),
            (key % 11 == 3).alias("memory_pressure"),
            (key % 13 == 5).alias("disk_pressure"),
            (key % 17 != 9).alias("ready"),
        )

    def valid_nodes(self) -> DataFrame:
        return self.nodes().filter("not unschedulable and not memory_pressure and not disk_pressure and ready")

    def demand(self) -> DataFrame:
        """Per order: summed quantity, and supplier and part of its first line."""
        line = F.col("l_linenumber").cast("long") * _FIRST
        return (
            self.table("lineitem")
            .groupBy(F.col("l_orderkey").alias("task_id"))
            .agg(
                F.floor(F.sum("l_quantity")).cast("long").alias("cpu"),
                (F.min(line + F.col("l_suppkey")) % _FIRST).alias("current_node"),
                (F.min(line + F.col("l_partkey")) % _FIRST).alias("part_id"),
            )
        )

    def tasks(self) -> DataFrame:
        """One row per order, with its demand and current node; node_id is the decision column."""
        customer = self.table("customer").select("c_custkey", "c_nationkey", "c_mktsegment")
        rows = self.table("orders").join(customer, F.col("o_custkey") == F.col("c_custkey")).withColumnRenamed("o_orderkey", "task_id")
        return rows.join(self.demand(), "task_id", "left").select(
            "task_id",
            F.col("o_custkey").alias("group_id"),
            F.col("o_orderstatus").alias("status"),
            F.col("c_mktsegment").alias("namespace"),
            priority(F.col("o_orderpriority")).alias("priority"),
            F.col("c_nationkey").cast("long").alias("volume_zone"),
            F.coalesce("cpu", F.lit(1)).cast("long").alias("cpu"),
            (F.floor(F.col("o_totalprice") / 1000) + 1).cast("long").alias("mem"),
            "current_node",
            "part_id",
            F.lit(None).cast("long").alias("node_id"),
        )

    def running(self) -> DataFrame:
        return self.tasks().filter("status = 'F' and current_node is not null")

    def pending(self) -> DataFrame:
        return self.tasks().filter("status = 'O'")

    def smallest_pending(self, n: int) -> DataFrame:
        """The n pending tasks of the smallest ids: a take-ordered of n rows, not a sort."""
        return self.pending().orderBy("task_id").limit(n)

    def arrivals(self) -> DataFrame:
        return self.table("events").select(
            "event_id",
            "ts",
            "user_id",
            "event_type",
            (F.floor("value") + 1).cast("long").alias("demand"),
            F.get_json_object("props", "$.k").cast("long").alias("k"),
        )

    def reservations(self) -> DataFrame:
        """What running tasks hold on each node."""
        own = self.running().groupBy(F.col("current_node").alias("node_id"))
        return own.agg(F.sum("cpu").alias("cpu"), F.sum("mem").alias("mem"), F.count(F.lit(1)).alias("n_tasks"))

    def taints(self) -> DataFrame:
        rows = F.array(F.when(F.col("node_id") % 7 == 2, "dedicated"), F.when(F.col("node_id") % 5 == 4, "batch"))
        return self.nodes().select("node_id", F.explode(F.array_compact(rows)).alias("key"))

    def tolerations(self) -> DataFrame:
        rows = F.array(F.when(F.col("namespace") == "MACHINERY", "dedicated"), F.when(F.col("priority") <= 2, "batch"))
        return self.tasks().select("task_id", F.explode(F.array_compact(rows)).alias("key"))

    def images(self) -> DataFrame:
        part = self.table("part").select(F.col("p_partkey").alias("part_id"), F.col("p_size").cast("long").alias("bytes"))
        return self.table("lineitem").select(F.col("l_suppkey").alias("node_id"), F.col("l_partkey").alias("part_id")).distinct().join(part, "part_id")

    def shards(self) -> DataFrame:
        return self.table("documents").groupBy("source", "lang").agg(F.sum("n_chars").alias("weight"))


def priority(text: Column) -> Column:
    """5 for the most urgent orders, 1 for the least."""
    return 6 - F.substring(text, 1, 1).cast("long")


def state_sql(h: int = 1) -> str:
    """The views as common table expressions, without the leading WITH."""
    return f"""
nodes AS (
  SELECT s_suppkey AS node_id, CAST(s_nationkey AS BIGINT) AS zone, CAST(n_regionkey AS BIGINT) AS domain,
         CAST((64 + 32 * (s_suppkey % 4)) * 50 * {h} AS BIGINT) AS cpu_cap,
         CAST((2000 + 1000 * (s_suppkey % 3)) * 5 * {h} AS BIGINT) AS mem_cap,
         CAST(60 + 10 * (s_suppkey % 3) AS BIGINT) AS task_cap, s_acctbal < 0 AS unschedulable,
         s_suppkey % 11 = 3 AS memory_pressure, s_suppkey % 13 = 5 AS disk_pressure, s_suppkey % 17 <> 9 AS ready
  FROM supplier JOIN nation ON s_nationkey = n_nationkey),
valid_nodes AS (SELECT * FROM nodes WHERE NOT unschedulable AND NOT memory_pressure AND NOT disk_pressure AND ready),
demand AS (
  SELECT l_orderkey AS task_id, CAST(floor(sum(l_quantity)) AS BIGINT) AS cpu,
         min(CAST(l_linenumber AS BIGINT) * {_FIRST} + l_suppkey) % {_FIRST} AS current_node,
         min(CAST(l_linenumber AS BIGINT) * {_FIRST} + l_partkey) % {_FIRST} AS part_id
  FROM lineitem GROUP BY l_orderkey),
tasks AS (
  SELECT o_orderkey AS task_id, o_custkey AS group_id, o_orderstatus AS status, c_mktsegment AS namespace,
         6 - CAST(substring(o_orderpriority, 1, 1) AS BIGINT) AS priority, CAST(c_nationkey AS BIGINT) AS volume_zone,
         coalesce(d.cpu, 1) AS cpu, CAST(floor(o_totalprice / 1000) AS BIGINT) + 1 AS mem, d.current_node, d.part_id
  FROM orders JOIN customer ON o_custkey = c_custkey LEFT JOIN demand d ON d.task_id = o_orderkey),
running AS (SELECT * FROM tasks WHERE status = 'F' AND current_node IS NOT NULL),
pending AS (SELECT * FROM tasks WHERE status = 'O'),
arrivals AS (
  SELECT event_id, ts, user_id, event_type, CAST(floor(value) AS BIGINT) + 1 AS demand,
         CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events),
reservations AS (
  SELECT current_node AS node_id, CAST(sum(cpu) AS BIGINT) AS cpu, CAST(sum(mem) AS BIGINT) AS mem, count(*) AS n_tasks
  FROM running GROUP BY current_node),
taints AS (
  SELECT node_id, 'dedicated' AS key FROM nodes WHERE node_id % 7 = 2
  UNION ALL SELECT node_id, 'batch' FROM nodes WHERE node_id % 5 = 4),
tolerations AS (
  SELECT task_id, 'dedicated' AS key FROM tasks WHERE namespace = 'MACHINERY'
  UNION ALL SELECT task_id, 'batch' FROM tasks WHERE priority <= 2),
images AS (
  SELECT DISTINCT l_suppkey AS node_id, l_partkey AS part_id, CAST(p_size AS BIGINT) AS bytes
  FROM lineitem JOIN part ON l_partkey = p_partkey),
shards AS (SELECT source, lang, CAST(sum(n_chars) AS BIGINT) AS weight FROM documents GROUP BY source, lang)"""


def with_state(query: str, h: int = 1) -> str:
    """A checking query over the state views; it may begin with further WITH members after a comma."""
    return f"WITH RECURSIVE {state_sql(h)}{query}"
