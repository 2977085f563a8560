create view requested as
  select task_id, current_node, case when task_id % 10 = 0 then task_id % 7 end as wanted from running;
-- hard
create view h07_nodename as
  select task_id, current_node, wanted from requested
  check (wanted is null or current_node = wanted);
