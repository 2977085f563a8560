-- hard
create view h01_04_conditions as
  select r.task_id, r.current_node from running r
  check (current_node in (select node_id from valid_nodes));
