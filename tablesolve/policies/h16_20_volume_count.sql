-- hard
create view h16_20_volume_count as
  select current_node as node_id, count(distinct part_id) as n_volumes
  from running group by current_node
  check (n_volumes <= 40);
