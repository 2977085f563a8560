-- hard
create view h09_volume_zone as
  select r.task_id, r.volume_zone, n.zone from running r join nodes n on r.current_node = n.node_id
  check (zone = volume_zone);
