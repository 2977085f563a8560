-- hard
create view h14_pod_affinity as
  select group_id, current_node as node_id, count(*) as n_tasks
  from running group by group_id, current_node
  check (n_tasks <= 1);
