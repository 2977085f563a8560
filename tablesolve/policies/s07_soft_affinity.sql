create view together as
  select group_id, current_node, count(*) as n_tasks from running group by group_id, current_node;
-- soft
create view s07_soft_affinity as select -sum(10 * (n_tasks - 1)) as value from together;
