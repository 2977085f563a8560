-- variable columns (node_id)
create table tasks (task_id bigint, cpu bigint, mem bigint, group_id bigint, node_id bigint);
create table nodes (node_id bigint, cpu_cap bigint, mem_cap bigint, zone bigint);
create table valid_nodes (node_id bigint, cpu_cap bigint);
create view big_nodes as select node_id from valid_nodes where cpu_cap > 5000;
create view used as select node_id, sum(cpu) as cpu from tasks group by node_id;
-- hard
create view member as select task_id, node_id from tasks check (node_id in (select node_id from valid_nodes));
-- hard
create view capacity as
  select n.node_id, n.cpu_cap, sum(t.cpu) as cpu from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cpu_cap
  check (cpu <= cpu_cap);
-- hard
create view spread_groups as select group_id, all_different(node_id) as apart from tasks group by group_id check (apart);
-- hard
create view ground_ok as select node_id, cpu_cap from valid_nodes check (cpu_cap > 0);
-- soft
create view balance as
  select min(cpu_cap - cpu) as value
  from (select n.node_id, n.cpu_cap, sum(t.cpu) as cpu from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cpu_cap) as s;
