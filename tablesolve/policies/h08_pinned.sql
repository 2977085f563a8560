create view plan as
  select task_id, current_node, case when priority >= 4 then current_node else (current_node + 1) % 50 end as new_node from running;
-- hard
create view h08_pinned as
  select task_id, current_node, new_node from plan
  check (new_node = current_node);
