-- hard
create view vm_may_migrate_only as
  select task_id, node_id, kind, current_node from tasks check (kind = 'vm' or current_node is null or node_id = current_node);
-- hard
create view vm_hosts as
  select t.task_id, t.node_id, t.kind, n.cpu_cap from tasks t join nodes n on t.node_id = n.node_id check (kind <> 'vm' or cpu_cap >= 4800);
-- hard
create view vm_per_host as
  select node_id, count(*) as n_vms from tasks where kind = 'vm' group by node_id check (n_vms <= 3);
-- hard
create view vm_apart as
  select group_id, kind, all_different(node_id) as apart from tasks where kind = 'vm' group by group_id, kind check (apart);
