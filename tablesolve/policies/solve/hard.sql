-- variable columns (node_id)
create table tasks (task_id bigint, group_id bigint, namespace string, kind string, priority bigint, volume_zone bigint, current_node bigint, cpu bigint, mem bigint, node_id bigint);
create table nodes (node_id bigint, zone bigint, domain bigint, cpu_cap bigint, mem_cap bigint, task_cap bigint);
create table valid_nodes (node_id bigint);
create table taints (node_id bigint, key string);
create table tolerations (task_id bigint, key string);
create view zones as select distinct zone, domain from nodes;
create view wanted as select min(node_id) as node_id from valid_nodes;
-- hard
create view h01_04_conditions as
  select task_id, node_id from tasks check (node_id in (select node_id from valid_nodes));
-- hard
create view h05_capacity as
  select n.node_id, n.cpu_cap, n.mem_cap, n.task_cap, sum(t.cpu) as cpu, sum(t.mem) as mem, count(*) as n_tasks
  from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cpu_cap, n.mem_cap, n.task_cap
  check (cpu <= cpu_cap and mem <= mem_cap and n_tasks <= task_cap);
-- hard
create view h06_ports as
  select node_id, task_id % 97 as port, count(*) as n_tasks from tasks group by node_id, task_id % 97 check (n_tasks <= 1);
-- hard
create view h07_nodename as
  select t.task_id, t.node_id, t.priority, w.node_id as named from tasks t cross join wanted w
  check (priority < 5 or node_id = named);
-- hard
create view h08_pinned as
  select task_id, node_id, kind, current_node from tasks check (kind <> 'pinned' or current_node is null or node_id = current_node);
-- hard
create view h09_volume_zone as
  select t.task_id, t.node_id, n.domain, z.domain as wanted from tasks t join nodes n on t.node_id = n.node_id join zones z on t.volume_zone = z.zone
  check (domain = wanted);
-- hard
create view h10_11_taints as
  select t.task_id, t.node_id, x.key from tasks t join taints x on t.node_id = x.node_id
  where not exists (select 1 from tolerations o where o.task_id = t.task_id and o.key = x.key)
  check (key is null);
-- hard
create view h12_13_node_affinity as
  select t.task_id, t.node_id, t.namespace, n.domain, n.cpu_cap from tasks t join nodes n on t.node_id = n.node_id
  check (namespace not in ('BUILDING', 'MACHINERY') or (namespace = 'BUILDING' and domain in (0, 1, 2)) or (namespace = 'MACHINERY' and cpu_cap >= 4800));
-- hard
create view h14_pod_affinity as
  select group_id % 10 as grp, all_different(node_id) as apart from tasks group by group_id % 10 check (apart);
-- hard
create view h14x_max_per_node as
  select group_id % 3 as grp, node_id, count(*) as n_tasks from tasks group by group_id % 3, node_id check (n_tasks <= 2);
-- hard
create view h15_service_domain as
  select t.group_id % 7 as service, all_equal(n.domain) as one from tasks t join nodes n on t.node_id = n.node_id group by t.group_id % 7 check (one);
-- hard
create view h16_20_volume_count as
  select node_id, count(*) as n_volumes from tasks where volume_zone is not null group by node_id check (n_volumes < 4);
