-- hard
create view h06_ports as
  select current_node as node_id, task_id % 97 as port, count(*) as n_tasks
  from running group by current_node, task_id % 97
  check (n_tasks <= 1);
