"""Ground operators around the methods: scans, joins, aggregates, windows, sets and functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DecimalType

from tablesolve import operators as ops
from tablesolve.functions import matches
from tablesolve.scenario import State, priority
from tablesolve.workloads._registry import query


def n_rows(name: str = "n"):
    return F.count(F.lit(1)).alias(name)


# --- scans, projections, filters ---------------------------------------------------------------


@query("SELECT 'nodes' AS name, count(*) AS n FROM nodes UNION ALL SELECT 'tasks', count(*) FROM tasks UNION ALL SELECT 'valid', count(*) FROM valid_nodes UNION ALL SELECT 'arrivals', count(*) FROM arrivals")
def src_scan_counts(s: State) -> DataFrame:
    tables = {"nodes": s.nodes(), "tasks": s.tasks(), "valid": s.valid_nodes(), "arrivals": s.arrivals()}
    parts = [df.agg(F.lit(name).alias("name"), n_rows()).select("name", "n") for name, df in tables.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


@query("SELECT task_id, CASE WHEN status = 'F' THEN 'running' WHEN status = 'O' THEN 'pending' ELSE 'reserve' END AS role, priority, cpu, mem FROM tasks")
def op_task_projection(s: State) -> DataFrame:
    role = F.when(F.col("status") == "F", "running").when(F.col("status") == "O", "pending").otherwise("reserve")
    return s.tasks().select("task_id", role.alias("role"), "priority", "cpu", "mem")


@query("SELECT node_id FROM valid_nodes")
def op_valid_nodes(s: State) -> DataFrame:
    return s.valid_nodes().select("node_id")


@query("SELECT p_partkey, p_brand FROM part WHERE p_brand LIKE '%2' OR regexp_matches(p_type, '^[A-E].*')")
def op_like_labels(s: State) -> DataFrame:
    return s.table("part").filter(F.col("p_brand").like("%2") | F.col("p_type").rlike("^[A-E].*")).select("p_partkey", "p_brand")


@query("SELECT count(*) AS n FROM tasks t JOIN nodes n ON t.current_node IS NOT DISTINCT FROM n.node_id")
def op_null_safe(s: State) -> DataFrame:
    t, n = s.tasks().select("current_node"), s.nodes().select(F.col("node_id").alias("n_id"))
    return t.join(n, F.col("current_node").eqNullSafe(F.col("n_id"))).agg(n_rows())


# --- joins ---------------------------------------------------------------------------------------

_JOINED = "SELECT n.zone, count(*) AS n, CAST(sum(t.cpu) AS BIGINT) AS cpu FROM running t JOIN nodes n ON t.current_node = n.node_id GROUP BY n.zone"


def _by_zone(s: State, hint: str | None) -> DataFrame:
    nodes = s.nodes().select(F.col("node_id").alias("n_id"), "zone")
    nodes = nodes.hint(hint) if hint else nodes
    joined = s.running().join(nodes, F.col("current_node") == F.col("n_id"))
    return joined.groupBy("zone").agg(n_rows(), F.sum("cpu").alias("cpu"))


@query(_JOINED)
def op_join_broadcast(s: State) -> DataFrame:
    return _by_zone(s, "broadcast")


@query(_JOINED)
def op_join_sortmerge(s: State) -> DataFrame:
    return _by_zone(s, "merge")


@query(_JOINED)
def op_join_shufflehash(s: State) -> DataFrame:
    return _by_zone(s, "shuffle_hash")


@query("SELECT coalesce(n.node_id, r.node_id) AS node_id, coalesce(r.n_tasks, 0) AS n_tasks, r.node_id IS NULL AS idle FROM nodes n FULL JOIN reservations r ON n.node_id = r.node_id")
def op_join_outer(s: State) -> DataFrame:
    r = s.reservations().withColumn("seen", F.lit(True))
    out = s.nodes().select("node_id").join(r, "node_id", "full")
    return out.select("node_id", F.coalesce("n_tasks", F.lit(0)).cast("long").alias("n_tasks"), F.col("seen").isNull().alias("idle"))


@query("SELECT task_id FROM tasks WHERE current_node IN (SELECT node_id FROM valid_nodes)")
def op_join_semi(s: State) -> DataFrame:
    good = s.valid_nodes().select(F.col("node_id").alias("n_id"))
    return s.tasks().join(good, F.col("current_node") == F.col("n_id"), "left_semi").select("task_id")


@query("SELECT task_id FROM tasks t WHERE NOT EXISTS (SELECT 1 FROM valid_nodes v WHERE v.node_id = t.current_node)")
def op_join_anti(s: State) -> DataFrame:
    good = s.valid_nodes().select(F.col("node_id").alias("n_id"))
    return s.tasks().join(good, F.col("current_node") == F.col("n_id"), "left_anti").select("task_id")


@query("SELECT count(*) AS n FROM nodes WHERE node_id NOT IN (SELECT current_node FROM tasks)")
def op_not_in_nulls(s: State) -> DataFrame:
    return s.spark.sql("select count(*) as n from {nodes} where node_id not in (select current_node from {tasks})", nodes=s.nodes(), tasks=s.tasks())


@query("SELECT a.zone, count(*) AS n FROM valid_nodes a JOIN valid_nodes b ON a.zone = b.zone AND a.cpu_cap < b.cpu_cap GROUP BY a.zone")
def op_join_theta_cell(s: State) -> DataFrame:
    a, b = s.valid_nodes().select("zone", "cpu_cap"), s.valid_nodes().select("zone", F.col("cpu_cap").alias("other"))
    return a.join(b, "zone").filter("cpu_cap < other").groupBy("zone").agg(n_rows())


@query(""", e AS (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t, event_type FROM events),
o AS (SELECT event_id AS outage_id, user_id % 50 AS node, t AS t0, t + 3600 AS t1 FROM e WHERE event_type = 'error')
SELECT e.event_id, o.outage_id FROM e JOIN o ON e.user_id % 50 = o.node AND e.t >= o.t0 AND e.t < o.t1 WHERE e.event_type = 'click'""")
def op_join_range(s: State) -> DataFrame:
    e = s.table("events").select("event_id", (F.col("user_id") % 50).alias("node"), F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"), "event_type")
    outages = e.filter("event_type = 'error'").select(F.col("event_id").alias("outage_id"), "node", F.col("t").alias("t0"), (F.col("t") + 3600).alias("t1"))
    clicks = e.filter("event_type = 'click'").select("event_id", "node", "t")
    return ops.range_join(clicks, outages, "t", "t0", "t1", 3600, ["node"]).select("event_id", "outage_id")


@query(""", a AS (SELECT event_id, user_id % 50 AS node, ts, event_type FROM events)
SELECT c.event_id, arg_max(e.event_id, (e.ts, e.event_id)) AS last_error FROM a c LEFT JOIN a e
ON e.node = c.node AND e.ts <= c.ts AND e.event_type = 'error' WHERE c.event_type = 'click' GROUP BY c.event_id""")
def op_join_asof(s: State) -> DataFrame:
    a = s.table("events").select("event_id", (F.col("user_id") % 50).alias("node"), "ts", "event_type")
    errors = a.filter("event_type = 'error'").select("node", "ts", F.col("event_id").alias("last_error"))
    clicks = a.filter("event_type = 'click'").select("event_id", "node", "ts")
    return ops.asof_join(clicks, errors, "node", "ts", "last_error", "last_error").select("event_id", "last_error")


@query("SELECT z.zone, c.node_id FROM (SELECT DISTINCT zone FROM valid_nodes) z, LATERAL (SELECT node_id FROM valid_nodes v WHERE v.zone = z.zone ORDER BY cpu_cap DESC, node_id LIMIT 2) c")
def op_join_lateral(s: State) -> DataFrame:
    return ops.top_per_group(s.valid_nodes(), ["zone"], [F.desc("cpu_cap"), F.asc("node_id")], 2).select("zone", "node_id")


@query("SELECT DISTINCT t.task_id, n.node_id FROM pending t JOIN valid_nodes n ON t.volume_zone = n.zone OR t.current_node = n.node_id")
def or_join_union(s: State) -> DataFrame:
    t = s.pending().select("task_id", "volume_zone", "current_node")
    n = s.valid_nodes().select("node_id", "zone")
    return ops.split_or_join(t, n, [("volume_zone", "zone"), ("current_node", "node_id")], ["task_id", "node_id"]).select("task_id", "node_id")


# --- aggregates -----------------------------------------------------------------------------------


@query("SELECT node_id, cpu, mem, n_tasks FROM reservations")
def op_reservations(s: State) -> DataFrame:
    return s.reservations()


@query("SELECT node_id, cpu, mem, n_tasks FROM reservations")
def op_reservations_salted(s: State) -> DataFrame:
    own = s.running().select(F.col("current_node").alias("node_id"), "cpu", "mem", F.lit(1).cast("long").alias("n_tasks"), "task_id")
    return ops.salted_sum(own, ["node_id"], ["cpu", "mem", "n_tasks"], 16)


@query("SELECT group_id, string_agg(task_id, ',' ORDER BY task_id) AS members FROM pending GROUP BY group_id")
def op_collect_members(s: State) -> DataFrame:
    return s.pending().groupBy("group_id").agg(F.array_join(F.array_sort(F.collect_set("task_id")), ",").alias("members"))


@query("SELECT group_id, count(DISTINCT current_node) AS n_nodes FROM running GROUP BY group_id")
def op_distinct(s: State) -> DataFrame:
    return s.running().groupBy("group_id").agg(F.countDistinct("current_node").alias("n_nodes"))


@query()
def op_approx_distinct(s: State) -> DataFrame:
    return s.running().groupBy("namespace").agg(F.approx_count_distinct("current_node", 0.02).alias("n_nodes"))


@query("SELECT current_node AS node_id, count(*) FILTER (WHERE priority >= 4) AS n_urgent, bool_and(cpu > 0) AS all_positive, bool_or(mem > 400) AS any_large, arg_max(task_id, (mem, task_id)) AS largest FROM running GROUP BY current_node")
def op_filter_agg(s: State) -> DataFrame:
    return s.running().groupBy(F.col("current_node").alias("node_id")).agg(
        F.count_if(F.col("priority") >= 4).alias("n_urgent"),
        F.bool_and(F.col("cpu") > 0).alias("all_positive"),
        F.bool_or(F.col("mem") > 400).alias("any_large"),
        F.max_by("task_id", F.struct("mem", "task_id")).alias("largest"),
    )


@query("SELECT priority, CAST(round(quantile_cont(cpu, 0.5) * 1000) AS BIGINT) AS p50, CAST(round(quantile_cont(cpu, 0.95) * 1000) AS BIGINT) AS p95, CAST(round(quantile_cont(cpu, 0.99) * 1000) AS BIGINT) AS p99 FROM tasks GROUP BY priority")
def op_percentile_latency(s: State) -> DataFrame:
    p = lambda q: F.round(F.percentile("cpu", F.lit(q)) * 1000).cast("long")
    return s.tasks().groupBy("priority").agg(p(0.5).alias("p50"), p(0.95).alias("p95"), p(0.99).alias("p99"))


@query("SELECT zone, CAST(round(stddev_pop(coalesce(r.cpu, 0)) * 100) AS BIGINT) AS spread FROM nodes n LEFT JOIN reservations r ON n.node_id = r.node_id GROUP BY zone")
def op_stddev_load(s: State) -> DataFrame:
    load = s.nodes().select("node_id", "zone").join(s.reservations(), "node_id", "left")
    return load.groupBy("zone").agg(F.round(F.stddev_pop(F.coalesce("cpu", F.lit(0))) * 100).cast("long").alias("spread"))


@query("SELECT domain, zone, count(*) AS n_nodes, CAST(sum(cpu_cap) AS BIGINT) AS cpu_cap FROM nodes GROUP BY ROLLUP (domain, zone)")
def op_rollup_capacity(s: State) -> DataFrame:
    return s.nodes().rollup("domain", "zone").agg(n_rows("n_nodes"), F.sum("cpu_cap").alias("cpu_cap"))


@query("SELECT status, namespace, CAST(grouping(status) * 2 + grouping(namespace) AS BIGINT) AS level, CAST(sum(cpu) AS BIGINT) AS cpu FROM tasks GROUP BY CUBE (status, namespace)")
def op_cube_load(s: State) -> DataFrame:
    return s.tasks().cube("status", "namespace").agg(F.grouping_id().cast("long").alias("level"), F.sum("cpu").alias("cpu"))


@query("SELECT status, priority, count(*) AS n FROM tasks GROUP BY GROUPING SETS ((status, priority), (priority), ())")
def op_grouping_sets(s: State) -> DataFrame:
    return s.spark.sql("select status, priority, count(*) as n from {t} group by grouping sets ((status, priority), (priority), ())", t=s.tasks())


@query("SELECT namespace, count(*) FILTER (WHERE status = 'F') AS F, count(*) FILTER (WHERE status = 'O') AS O, count(*) FILTER (WHERE status = 'P') AS P FROM tasks GROUP BY namespace")
def op_pivot_status(s: State) -> DataFrame:
    return s.tasks().groupBy("namespace").pivot("status", ["F", "O", "P"]).agg(n_rows()).fillna(0)


@query("SELECT node_id, 'cpu' AS resource, cpu AS used FROM reservations UNION ALL SELECT node_id, 'mem', mem FROM reservations")
def op_unpivot_resources(s: State) -> DataFrame:
    return s.reservations().unpivot("node_id", ["cpu", "mem"], "resource", "used")


# --- windows --------------------------------------------------------------------------------------


@query("SELECT task_id, CAST(floor((row_number() OVER (PARTITION BY volume_zone % 5 ORDER BY priority DESC, task_id) - 1) / 50) AS BIGINT) AS batch_id FROM pending")
def win_batch_id(s: State) -> DataFrame:
    t = s.pending().withColumn("cell_id", F.col("volume_zone") % 5)
    return ops.batches(t, "cell_id", [F.desc("priority"), F.asc("task_id")], 50).select("task_id", "batch_id")


@query("SELECT node_id, rank() OVER w AS r, dense_rank() OVER w AS d FROM nodes WINDOW w AS (PARTITION BY domain ORDER BY cpu_cap DESC, mem_cap DESC)")
def win_ranks(s: State) -> DataFrame:
    w = Window.partitionBy("domain").orderBy(F.desc("cpu_cap"), F.desc("mem_cap"))
    return s.nodes().select("node_id", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"))


@query("SELECT node_id, CAST(ntile(4) OVER (PARTITION BY domain ORDER BY node_id) AS BIGINT) AS cell_id FROM nodes")
def win_ntile_cells(s: State) -> DataFrame:
    return s.nodes().select("node_id", F.ntile(4).over(Window.partitionBy("domain").orderBy("node_id")).cast("long").alias("cell_id"))


@query("SELECT event_id, CAST(epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY event_id) AS BIGINT) AS gap FROM events")
def win_lag_gap(s: State) -> DataFrame:
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    return s.table("events").select("event_id", (t - F.lag(t).over(Window.partitionBy("user_id").orderBy("event_id"))).alias("gap"))


@query("SELECT task_id, CAST(sum(cpu) OVER (PARTITION BY volume_zone ORDER BY task_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS prefix FROM pending")
def win_prefix_demand(s: State) -> DataFrame:
    w = Window.partitionBy("volume_zone").orderBy("task_id").rowsBetween(Window.unboundedPreceding, 0)
    return s.pending().select("task_id", F.sum("cpu").over(w).alias("prefix"))


@query("SELECT event_id, CAST(sum(demand) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS BIGINT) AS hour_load FROM arrivals")
def win_range_load(s: State) -> DataFrame:
    t = F.unix_seconds(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("event_type").orderBy(t).rangeBetween(-3600, 0)
    return s.arrivals().select("event_id", F.sum("demand").over(w).alias("hour_load"))


@query("SELECT DISTINCT demand, CAST(floor(cume_dist() OVER (ORDER BY demand) * 1000000 + 1e-6) AS BIGINT) AS ppm FROM arrivals")
def win_ecdf(s: State) -> DataFrame:
    return ops.ecdf(s.arrivals(), "demand")


@query("SELECT node_id, cpu FROM reservations ORDER BY cpu DESC, node_id LIMIT 10")
def top_hot_nodes(s: State) -> DataFrame:
    return s.reservations().orderBy(F.desc("cpu"), "node_id").limit(10).select("node_id", "cpu")


@query("SELECT zone, node_id FROM (SELECT *, row_number() OVER (PARTITION BY zone ORDER BY mem_cap DESC, node_id) AS r FROM nodes) WHERE r <= 3")
def topk_nodes_per_zone(s: State) -> DataFrame:
    return ops.top_per_group(s.nodes(), ["zone"], [F.desc("mem_cap"), F.asc("node_id")], 3).select("zone", "node_id")


# --- sets and subqueries -----------------------------------------------------------------------------


@query("SELECT task_id, kind FROM (SELECT task_id, 'vm' AS kind FROM running UNION ALL SELECT task_id, 'pod' FROM pending)")
def set_union_tasks(s: State) -> DataFrame:
    vm, pod = s.running().select("task_id", F.lit("vm").alias("kind")), s.pending().select("task_id", F.lit("pod").alias("kind"))
    return vm.unionByName(pod)


@query("SELECT node_id FROM valid_nodes INTERSECT SELECT node_id FROM images")
def set_intersect_nodes(s: State) -> DataFrame:
    return s.valid_nodes().select("node_id").intersect(s.images().select("node_id"))


@query("SELECT task_id, current_node FROM running EXCEPT ALL SELECT task_id, current_node FROM running WHERE current_node IN (SELECT node_id FROM valid_nodes)")
def set_migrated(s: State) -> DataFrame:
    run = s.running().select("task_id", "current_node")
    good = s.valid_nodes().select(F.col("node_id").alias("n_id"))
    return run.exceptAll(run.join(good, F.col("current_node") == F.col("n_id"), "left_semi"))


@query("""SELECT t.task_id, (SELECT count(*) FROM valid_nodes v WHERE v.zone = t.volume_zone) AS n_candidates
FROM pending t WHERE EXISTS (SELECT 1 FROM valid_nodes v WHERE v.zone = t.volume_zone AND v.cpu_cap >= t.cpu)""")
def unnest_equiv(s: State) -> DataFrame:
    t, v = s.pending().select("task_id", "volume_zone", "cpu"), s.valid_nodes()
    per_zone = v.groupBy(F.col("zone").alias("volume_zone")).agg(n_rows("n_candidates"), F.max("cpu_cap").alias("most"))
    return t.join(per_zone, "volume_zone").filter("most >= cpu").select("task_id", "n_candidates")


# --- functions --------------------------------------------------------------------------------------


@query("SELECT o_orderkey, 6 - CAST(substring(o_orderpriority, 1, 1) AS BIGINT) AS priority, lower(substring(o_orderpriority, 3)) AS label FROM orders")
def fn_priority(s: State) -> DataFrame:
    p = F.col("o_orderpriority")
    return s.table("orders").select("o_orderkey", priority(p).alias("priority"), F.lower(F.substring(p, 3, 100)).alias("label"))


@query("SELECT s_suppkey, lpad(CAST(s_suppkey AS VARCHAR), 8, '0') AS padded, upper(regexp_extract(s_name, '([A-Za-z]+)', 1)) AS stem, concat_ws('/', 'zone', CAST(s_nationkey AS VARCHAR)) AS path FROM supplier")
def fn_strings(s: State) -> DataFrame:
    return s.table("supplier").select(
        "s_suppkey",
        F.lpad(F.col("s_suppkey").cast("string"), 8, "0").alias("padded"),
        F.upper(F.regexp_extract("s_name", "([A-Za-z]+)", 1)).alias("stem"),
        F.concat_ws("/", F.lit("zone"), F.col("s_nationkey").cast("string")).alias("path"),
    )


@query("SELECT CAST(date_trunc('hour', ts) AS VARCHAR) AS hour, count(*) AS n FROM events GROUP BY 1")
def fn_arrival_rate(s: State) -> DataFrame:
    return s.table("events").groupBy(F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss").alias("hour")).agg(n_rows())


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(dayofyear(o_orderdate) AS BIGINT) AS d, CAST(CAST(o_orderdate AS DATE) + 30 AS VARCHAR) AS due FROM orders")
def fn_dates(s: State) -> DataFrame:
    d = F.col("o_orderdate")
    return s.table("orders").select("o_orderkey", F.year(d).cast("long").alias("y"), F.dayofyear(d).cast("long").alias("d"), F.date_add(F.to_date(d), 30).cast("string").alias("due"))


@query("SELECT task_id, cpu // 7 AS q, cpu % 7 AS r, greatest(cpu, mem) AS hi, least(cpu, mem) AS lo, xor(cpu, mem) AS x, (task_id * 7919 + 17) % 1009 AS perm FROM tasks")
def fn_math(s: State) -> DataFrame:
    return s.tasks().select(
        "task_id",
        F.expr("cpu div 7").alias("q"),
        F.pmod("cpu", F.lit(7)).alias("r"),
        F.greatest("cpu", "mem").alias("hi"),
        F.least("cpu", "mem").alias("lo"),
        F.col("cpu").bitwiseXOR(F.col("mem")).alias("x"),
        F.pmod(F.col("task_id") * 7919 + 17, F.lit(1009)).alias("perm"),
    )


@query(""", d AS (SELECT t.task_id, list(v.node_id ORDER BY v.node_id) AS dom FROM pending t JOIN valid_nodes v ON v.zone = t.volume_zone GROUP BY t.task_id)
SELECT task_id, len(dom) AS size, list_contains(dom, task_id % 100) AS holds, array_to_string(list_slice(dom, 1, 3), ',') AS head FROM d""")
def fn_array_domains(s: State) -> DataFrame:
    v = s.valid_nodes().groupBy(F.col("zone").alias("volume_zone")).agg(F.array_sort(F.collect_list("node_id")).alias("dom"))
    d = s.pending().select("task_id", "volume_zone").join(v, "volume_zone")
    return d.select("task_id", F.size("dom").cast("long").alias("size"), F.array_contains("dom", F.col("task_id") % 100).alias("holds"), F.array_join(F.slice("dom", 1, 3), ",").alias("head"))


@query(""", g AS (SELECT group_id, list(cpu ORDER BY task_id) AS c FROM pending GROUP BY group_id)
SELECT group_id, CAST(list_sum(list_transform(c, lambda x: x * 2)) AS BIGINT) AS doubled, len(list_filter(c, lambda x: x > 100)) AS large, list_bool_and(list_transform(c, lambda x: x > 0)) AS positive FROM g""")
def fn_array_hof(s: State) -> DataFrame:
    g = s.pending().groupBy("group_id").agg(F.collect_list("cpu").alias("c"))
    return g.select(
        "group_id",
        F.aggregate(F.transform("c", lambda x: x * 2), F.lit(0).cast("long"), lambda a, x: a + x).alias("doubled"),
        F.size(F.filter("c", lambda x: x > 100)).cast("long").alias("large"),
        F.forall("c", lambda x: x > 0).alias("positive"),
    )


@query("SELECT vec_id, CAST(len(embedding) AS BIGINT) AS dims, CAST(list_position(embedding, list_max(embedding)) AS BIGINT) AS top FROM embeddings")
def fn_vector_dims(s: State) -> DataFrame:
    v = F.col("embedding")
    return s.table("embeddings").select("vec_id", F.size(v).cast("long").alias("dims"), F.array_position(v, F.array_max(v)).alias("top"))


@query("SELECT node_id, CAST(zone AS VARCHAR) AS zone_label, CASE WHEN cpu_cap >= 6400 THEN 'large' ELSE 'small' END AS tier FROM nodes")
def fn_map_labels(s: State) -> DataFrame:
    tier = F.when(F.col("cpu_cap") >= 6400, "large").otherwise("small")
    labels = F.map_from_entries(F.array(F.struct(F.lit("zone"), F.col("zone").cast("string")), F.struct(F.lit("tier"), tier)))
    rows = s.nodes().select("node_id", labels.alias("labels")).filter(F.map_contains_key("labels", "tier"))
    return rows.select("node_id", F.element_at("labels", "zone").alias("zone_label"), F.element_at("labels", "tier").alias("tier"))


@query("SELECT event_id, k, k % 3 = 0 AS third FROM arrivals")
def fn_props_labels(s: State) -> DataFrame:
    parsed = s.table("events").select("event_id", F.from_json("props", "k bigint").alias("p"))
    return parsed.select("event_id", F.col("p.k").alias("k"), (F.col("p.k") % 3 == 0).alias("third"))


@query("SELECT o_orderkey, CAST(round(CAST(o_totalprice AS DECIMAL(18, 2)) * 100) AS BIGINT) AS cents FROM orders")
def fn_decimal_scale(s: State) -> DataFrame:
    return s.table("orders").select("o_orderkey", (F.col("o_totalprice").cast(DecimalType(18, 2)) * 100).cast("long").alias("cents"))


@query(""", l AS (SELECT node_id, CAST(zone AS VARCHAR) AS zone, CASE WHEN cpu_cap >= 6400 THEN 'large' ELSE 'small' END AS tier, cpu_cap FROM nodes)
SELECT node_id, zone IN ('1', '2', '3') AS is_in, zone NOT IN ('1', '2', '3') AS not_in, true AS exist, true AS absent, cpu_cap > 5000 AS gt, cpu_cap < 5000 AS lt FROM l""")
def match_expressions(s: State) -> DataFrame:
    labels = F.create_map(F.lit("zone"), F.col("zone").cast("string"), F.lit("cpu"), F.col("cpu_cap").cast("string"))
    rows = s.nodes().select("node_id", labels.alias("labels"))
    m = lambda *e: matches(F.col("labels"), *e)
    return rows.select(
        "node_id",
        m("zone", "In", ["1", "2", "3"]).alias("is_in"),
        m("zone", "NotIn", ["1", "2", "3"]).alias("not_in"),
        m("cpu", "Exists", []).alias("exist"),
        m("gpu", "DoesNotExist", []).alias("absent"),
        m("cpu", "Gt", ["5000"]).alias("gt"),
        m("cpu", "Lt", ["5000"]).alias("lt"),
    )


@query("SELECT node_id, used_permille(cpu, cap) AS permille FROM (SELECT n.node_id, coalesce(r.cpu, 0) AS cpu, cpu_cap AS cap FROM nodes n LEFT JOIN reservations r ON n.node_id = r.node_id)".replace("used_permille(cpu, cap)", "cpu * 1000 // cap"))
def fn_sql_udf(s: State) -> DataFrame:
    s.spark.sql("create or replace temporary function used_permille(used bigint, cap bigint) returns bigint return used * 1000 div cap")
    load = s.nodes().join(s.reservations(), "node_id", "left")
    return load.select("node_id", F.call_function("used_permille", F.coalesce("cpu", F.lit(0)), F.col("cpu_cap")).alias("permille"))


# --- event-time windows (batch twins of the streaming operators) ----------------------------------------


@query("SELECT CAST(time_bucket(INTERVAL '1 hour', ts) AS VARCHAR) AS window_start, count(*) AS n, CAST(sum(demand) AS BIGINT) AS demand FROM arrivals GROUP BY 1")
def str_tumbling_arrivals(s: State) -> DataFrame:
    w = s.arrivals().groupBy(F.window("ts", "1 hour")).agg(n_rows(), F.sum("demand").alias("demand"))
    return w.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "n", "demand")


@query(""", w AS (SELECT time_bucket(INTERVAL '30 minutes', ts) - o.i * INTERVAL '30 minutes' AS start, demand FROM arrivals, (VALUES (0), (1)) AS o(i))
SELECT CAST(start AS VARCHAR) AS window_start, count(*) AS n FROM w GROUP BY 1""")
def str_sliding(s: State) -> DataFrame:
    w = s.arrivals().groupBy(F.window("ts", "1 hour", "30 minutes")).agg(n_rows())
    return w.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), "n")


@query(""", g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL '2 hours' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
i AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, count(DISTINCT session) AS sessions FROM i GROUP BY user_id""")
def str_session_users(s: State) -> DataFrame:
    w = s.arrivals().groupBy("user_id", F.session_window("ts", "2 hours")).agg(n_rows())
    return w.groupBy("user_id").agg(n_rows("sessions"))


@query("SELECT count(*) AS n FROM (SELECT DISTINCT user_id, event_type, ts FROM events)")
def str_dedup(s: State) -> DataFrame:
    return s.table("events").dropDuplicates(["user_id", "event_type", "ts"]).agg(n_rows())


@query("SELECT a.event_id AS created, b.event_id AS failed FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL '6 hours' WHERE a.event_type = 'signup' AND b.event_type = 'error'")
def str_interval_join(s: State) -> DataFrame:
    e = s.table("events")
    a = e.filter("event_type = 'signup'").select(F.col("event_id").alias("created"), "user_id", F.col("ts").alias("t0"))
    b = e.filter("event_type = 'error'").select(F.col("event_id").alias("failed"), "user_id", F.col("ts").alias("t1"))
    return a.join(b, "user_id").filter("t1 >= t0 and t1 <= t0 + interval 6 hours").select("created", "failed")


@query("SELECT node_id, cpu, mem, n_tasks FROM reservations")
def incr_counters_equal_full(s: State) -> DataFrame:
    from tablesolve.streaming import apply_delta

    run = s.running()
    base = None
    for part in range(3):
        delta = run.filter(F.col("task_id") % 3 == part).select(F.col("current_node").alias("node_id"), "cpu", "mem", F.lit(1).cast("long").alias("n_tasks"))
        base = apply_delta(base, delta)
    return base


@query("SELECT group_id, count(*) = count(DISTINCT current_node) AS distinct_nodes, count(*) AS n FROM running GROUP BY group_id")
def alldiff_groups(s: State) -> DataFrame:
    from tablesolve.functions import all_different

    return s.running().groupBy("group_id").agg(all_different(F.col("current_node")).alias("distinct_nodes"), n_rows())


@query("SELECT group_id, count(DISTINCT n.zone) <= 1 AS together FROM running r JOIN nodes n ON r.current_node = n.node_id GROUP BY group_id")
def agg_all_equal(s: State) -> DataFrame:
    from tablesolve.functions import all_equal

    zone = s.nodes().select(F.col("node_id").alias("current_node"), "zone")
    return s.running().join(F.broadcast(zone), "current_node").groupBy("group_id").agg(all_equal(F.col("zone")).alias("together"))


@query("SELECT volume_zone, max(cpu) - min(cpu) AS spread FROM pending GROUP BY volume_zone")
def agg_spread(s: State) -> DataFrame:
    from tablesolve.functions import spread

    return s.pending().groupBy("volume_zone").agg(spread(F.col("cpu")).alias("spread"))
