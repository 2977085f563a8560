-- soft
create view s06_preferred_labels as
  select count(*) as value from running r join nodes n on r.current_node = n.node_id
  where (r.priority >= 4 and n.cpu_cap >= 6400) or (r.priority <= 2 and n.cpu_cap < 4800);
