create view limits as
  select n.node_id, n.cpu_cap, sum(2 * r.cpu) as cpu_limit from running r join nodes n on r.current_node = n.node_id group by n.node_id, n.cpu_cap;
-- soft
create view s08_limits as select -sum(case when cpu_limit > cpu_cap then 1 else 0 end) as value from limits;
