-- soft
create view s09_images as
  select sum(i.bytes) as value from running r join images i on r.current_node = i.node_id and r.part_id = i.part_id;
