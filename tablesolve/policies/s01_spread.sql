create view per_zone as
  select r.group_id, n.zone, count(*) as n_tasks from running r join nodes n on r.current_node = n.node_id group by r.group_id, n.zone;
-- soft
create view s01_spread as
  select -sum(most) as value from (select group_id, max(n_tasks) as most from per_zone group by group_id) as g;
