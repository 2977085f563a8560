create view terms as
  select task_id, current_node, namespace from running where namespace in ('BUILDING', 'MACHINERY');
-- hard
create view h12_13_node_affinity as
  select t.task_id, t.namespace, n.domain, n.cpu_cap from terms t join nodes n on t.current_node = n.node_id
  check ((namespace = 'BUILDING' and domain in (0, 1, 2)) or (namespace = 'MACHINERY' and cpu_cap >= 4800));
