-- variable columns (node_id)
create table tasks (task_id bigint, priority bigint, cpu bigint, current_node bigint, weight bigint, node_id bigint);
create table nodes (node_id bigint, cpu_cap bigint, most_evicted bigint);
-- hard
create view capacity as
  select n.node_id, n.cpu_cap, sum(t.cpu) as cpu from tasks t join nodes n on t.node_id = n.node_id group by n.node_id, n.cpu_cap check (cpu <= cpu_cap);
-- hard
create view stay_or_go as
  select task_id, node_id, current_node from tasks check (current_node is null or node_id = current_node or node_id = -1);
-- hard
create view evictions as
  select n.node_id, n.most_evicted, count(*) as n_bound
  from tasks t join nodes n on t.node_id = n.node_id where t.current_node is not null group by n.node_id, n.most_evicted check (n_bound <= most_evicted);
-- soft
create view placed as select sum(case when node_id = -1 then 0 else weight end) as value from tasks;
