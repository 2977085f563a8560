create view untolerated as
  select r.task_id, t.key from running r join taints t on r.current_node = t.node_id
  where not exists (select 1 from tolerations o where o.task_id = r.task_id and o.key = t.key);
-- hard
create view h10_11_taints as
  select task_id, count(*) as n_keys from untolerated group by task_id
  check (n_keys = 0);
